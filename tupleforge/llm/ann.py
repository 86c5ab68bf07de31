"""Nearest neighbours by inner product with randomly rotated one-bit codes.

An index row is a vector's code: the signs of its offset from a centre after a random isometry into more dimensions, packed into bits, with the
offset's length and the inner product of offset and code as corrections. A code gives an estimate of the inner product with a query,
from bit counts of the code under four bit planes of the quantised query, and a bound on its error that shrinks with the number of
bits. Vectors whose upper bound reaches the k-th lower bound of a query are scored exactly on the original vectors.

Queries and indexed vectors meet in blocks: every vector goes to every block of queries, in units of bounded size, and a unit hands on
its k best for each query, so the last step sees few rows of each query. The centre is fitted on at most SAMPLE vectors; every row is
indexed, once, into a written table. All queries meet all codes, so work grows with queries times vectors: lists of near vectors to
probe don't pay unless vectors lie in clusters.

Defined results: vectors that are null, empty, all zero, or hold null or non-finite components take no part; vectors of
different lengths don't meet; a query's own row is never its neighbour, another row with its vec_id may be; rows that repeat a vec_id and
its vector are one query; with fewer candidates than k all are returned; equal scores go to smaller ids; a null vec_id takes no part; an
empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tupleforge.llm.common import keep_table

#: Vectors that the centre is fitted on, at most, and bits of a code for each component.
SAMPLE, BITS = 4_096, 4
#: Standard errors of an error bound. Measured on the given vectors: 0.994 of all neighbours found (0.998 at 1.5, all at 2), 3 % of 10,256 and 8 % of 2,000
#: vectors scored for each query.
ERRORS = 1.25
#: Bits of a component of a quantised query.
PLANES = 4
#: Queries and vectors of a unit, about, and queries that are estimated at once.
QUERY_BLOCK, VECTOR_BLOCK, AT_ONCE = 4_096, 8_192, 64
_SEED = 5
_ISOMETRIES: dict[int, np.ndarray] = {}


def isometry(dim: int) -> np.ndarray:
    """A random dim x (BITS * dim) matrix with orthonormal rows."""
    if dim not in _ISOMETRIES:
        full, _ = np.linalg.qr(np.random.default_rng(_SEED + dim).normal(size=(BITS * dim, dim)))
        _ISOMETRIES[dim] = np.ascontiguousarray(full.T)
    return _ISOMETRIES[dim]


def usable(vector: Column) -> Column:
    finite = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce(vector.isNotNull() & (F.size(vector) > 0) & finite & F.exists(vector, lambda x: x != 0), F.lit(False))


def centres(vectors: DataFrame, most: int = SAMPLE) -> dict[int, np.ndarray]:
    """The mean of a bounded sample (by hash of vec_id) for each length of vectors."""
    sample = vectors.orderBy(F.xxhash64("vec_id"), "vec_id").limit(most).select("embedding").toPandas()["embedding"]
    by_dim: dict[int, list] = {}
    for v in sample:
        by_dim.setdefault(len(v), []).append(np.asarray(v, dtype=np.float64))
    return {dim: np.mean(own, axis=0) for dim, own in by_dim.items()}


def encode(vectors: np.ndarray, centre: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Packed signs in 64-bit words, offset lengths, and inner products of unit offsets with their codes."""
    offset = vectors - centre
    length = np.linalg.norm(offset, axis=1)
    turned = (offset / np.where(length > 0, length, 1)[:, None]) @ isometry(vectors.shape[1])
    return packed(turned >= 0), length, np.abs(turned).sum(1) / math.sqrt(turned.shape[1])


def packed(bits: np.ndarray) -> np.ndarray:
    """Rows of bits as rows of 64-bit words."""
    wide = np.zeros((len(bits), -(-bits.shape[1] // 64) * 64), dtype=bool)
    wide[:, : bits.shape[1]] = bits
    return np.packbits(wide, axis=1).view(np.uint64)


def estimate(codes: np.ndarray, length: np.ndarray, agree: np.ndarray, queries: np.ndarray, centre: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Estimated inner products (queries x vectors) and the bounds of their errors."""
    turned = queries @ isometry(queries.shape[1])
    bits = turned.shape[1]
    least = turned.min(1)
    step = np.maximum((turned.max(1) - least) / ((1 << PLANES) - 1), 1e-12)
    level = np.rint((turned - least[:, None]) / step[:, None]).astype(np.uint8)
    counts = np.zeros((len(queries), len(codes)), dtype=np.uint16)
    for plane in range(PLANES):
        words = packed((level >> plane) & 1 == 1)
        for w in range(codes.shape[1]):
            counts += np.bitwise_count(words[:, w, None] & codes[None, :, w]).astype(np.uint16) << np.uint16(plane)
    ones = np.bitwise_count(codes).sum(1, dtype=np.float32)
    agree = np.maximum(agree, 1e-9)
    raw = (2 * (counts * step[:, None].astype(np.float32) + ones * least[:, None].astype(np.float32)) - turned.sum(1)[:, None].astype(np.float32)) / np.float32(math.sqrt(bits))
    value = (queries @ centre)[:, None].astype(np.float32) + raw * (length / agree).astype(np.float32)
    norms = np.linalg.norm(queries, axis=1)
    rounding = (step * math.sqrt(1 / 6))[:, None] * (length / agree)[None, :]
    spread = norms[:, None] * (length * np.sqrt(np.maximum(1 - agree**2, 0)) / agree / math.sqrt(max(bits - 1, 1)))[None, :]
    return value, (np.hypot(spread, rounding) * ERRORS + 1e-6).astype(np.float32)


def _index_rows(shared):
    def index(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in batches:
            for dim, own in frame.groupby(frame["embedding"].map(len)):
                vectors = np.stack([np.asarray(v, dtype=np.float64) for v in own["embedding"]]) + 0.0  # one zero, as bytes are compared
                codes, length, agree = encode(vectors, shared.value.get(dim, np.zeros(dim)))
                kept = vectors.astype(np.float32)
                kept = kept if (kept == vectors).all() else vectors
                yield pd.DataFrame({"vec_id": own["vec_id"].to_numpy(), "asked": own["asked"].to_numpy(), "dim": dim, "code": [c.tobytes() for c in codes], "length": length, "agree": agree, "vector": [v.tobytes() for v in kept]})

    return index


def _matrix(column: pd.Series, dim: int) -> np.ndarray:
    """Vectors from their bytes, which are of either width."""
    return np.stack([np.frombuffer(x, dtype=np.float32 if len(x) == 4 * dim else np.float64).astype(np.float64) for x in column])


def candidates(value: np.ndarray, spread: np.ndarray, k: int) -> np.ndarray:
    """For each query (row), which vectors' upper bounds reach its k-th lower bound."""
    if value.shape[1] <= k:
        return np.ones(value.shape, dtype=bool)
    floor = np.partition(value - spread, value.shape[1] - k, axis=1)[:, value.shape[1] - k]
    return value + spread >= floor[:, None]


def _search_unit(shared, k: int):
    schema = ["query_id", "query_row", "vec_id", "score"]

    def search(found: pd.DataFrame, asked: pd.DataFrame) -> pd.DataFrame:
        if not len(found) or not len(asked):
            return pd.DataFrame(columns=schema)
        dim = int(found["dim"].iloc[0])
        centre = shared.value.get(dim, np.zeros(dim))
        vectors, queries = _matrix(found["vector"], dim), _matrix(asked["vector"], dim)
        codes = np.stack([np.frombuffer(x, dtype=np.uint64) for x in found["code"]])
        length, agree = found["length"].to_numpy(), found["agree"].to_numpy()
        ids, rows, query_ids, query_rows = found["vec_id"].to_numpy(), found["row"].to_numpy(), asked["vec_id"].to_numpy(), asked["row"].to_numpy()
        out = []
        for at in range(0, len(queries), AT_ONCE):
            own = slice(at, at + AT_ONCE)
            # One more than k, as a query's own row may be among the best.
            hopeful = candidates(*estimate(codes, length, agree, queries[own], centre), k + 1)
            for j, mine in enumerate(hopeful, at):
                picked = np.flatnonzero(mine)
                picked = picked[rows[picked] != query_rows[j]]
                scores = (vectors[picked] * queries[j]).sum(1)
                best = np.lexsort((ids[picked], -scores))[:k]
                out.append((np.full(len(best), query_ids[j]), np.full(len(best), query_rows[j]), ids[picked][best], scores[best]))
        return pd.DataFrame({c: np.concatenate(x) for c, x in zip(schema, zip(*out, strict=True), strict=True)})

    return search


def nearest(embeddings: DataFrame, is_query: Column, k: int = 20) -> DataFrame:
    """The k nearest of every query row: query_id, rank, vec_id, score."""
    known = F.col("vec_id").isNotNull() & usable(F.col("embedding"))
    vectors = embeddings.filter(known).select(F.col("vec_id").cast("long").alias("vec_id"), "embedding", F.coalesce(is_query, F.lit(False)).alias("asked"))
    shared = embeddings.sparkSession.sparkContext.broadcast(centres(vectors))
    made = vectors.mapInPandas(_index_rows(shared), "vec_id long, asked boolean, dim int, code binary, length double, agree double, vector binary")
    index = keep_table(made.withColumn("row", F.monotonically_increasing_id()))
    queries = index.filter("asked").groupBy("vec_id", "dim", "vector").agg(F.min("row").alias("row"))
    counts = index.agg(F.count(F.lit(1)), F.count(F.when(F.col("asked"), 1))).first()
    query_blocks, vector_blocks = max(1, -(-counts[1] // QUERY_BLOCK)), max(1, -(-counts[0] // VECTOR_BLOCK))
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    own = lambda n, seed: F.pmod(F.xxhash64("row", F.lit(seed)), F.lit(n)).cast("int")
    found = index.drop("asked").withColumn("vb", own(vector_blocks, 1)).withColumn("qb", every(query_blocks))
    asked = queries.withColumn("qb", own(query_blocks, 2)).withColumn("vb", every(vector_blocks))
    unit = ["dim", "qb", "vb"]
    best = found.groupBy(*unit).cogroup(asked.groupBy(*unit)).applyInPandas(_search_unit(shared, k), "query_id long, query_row long, vec_id long, score double")
    rank = F.row_number().over(Window.partitionBy("query_id", "query_row").orderBy(F.desc("score"), "vec_id"))
    return best.withColumn("rank", rank).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def recall(found: DataFrame, exact: DataFrame) -> float:
    """Share of the exact neighbours that were found."""
    keys = ["query_id", "vec_id"]
    return found.select(*keys).join(exact.select(*keys), keys).count() / max(1, exact.count())
