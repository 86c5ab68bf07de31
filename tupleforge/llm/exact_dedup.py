"""Exact deduplication by skew-safe combining.

Every stage compares full content; digests only deal rows out. Each input partition first merges its own equal texts; the
groups that are left meet in salted digest groups, where a salt comes from the input partition, so no digest meets in
one task however often it occurs; the winners of the salts are merged at last. Content travels compressed, and
equal compressed bytes mean equal content. Documents get their group by a join with the groups of more than one text on digest and
content, which adaptive execution can split on hot digests.

Defined results: a null text counts as empty; texts without any visible character are equal to each other; exactly one row of each
group is kept, also where several have the winner's doc_id and length (the first of the written ones); a null doc_id stays only
if no other row of its group is as long; an empty table gives no rows; other columns are not looked at.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pandas as pd
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tupleforge.llm.common import WHITE_SPACE, give_back, in_batches, keep_table

#: Salted groups of one digest.
SALTS = 32
#: A partition's local groups are handed on when their content reaches this size, so memory stays bounded.
LOCAL_BYTES = 24_000_000
_DROP = {ord(c): None for c in WHITE_SPACE}
_LOCAL = "digest binary, second binary, salt int, content binary, win_len long, win_id long, n long"


def normalised(text: Column) -> Column:
    return F.translate(F.coalesce(text, F.lit("")), WHITE_SPACE, "")


def _local_groups(digest_bytes: int, salts: int):
    def combine(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import zstandard

        squeeze = zstandard.ZstdCompressor(level=1).compress
        salt = TaskContext.get().partitionId() % salts
        groups: dict[bytes, list[list]] = {}
        held = 0

        def rows() -> pd.DataFrame:
            out = [(digest, second, salt, content, n_cp, doc_id, n) for digest, found in groups.items() for content, n_cp, doc_id, n, second in found]
            frame = pd.DataFrame(out, columns=["digest", "second", "salt", "content", "win_len", "win_id", "n"])
            frame["win_id"] = frame["win_id"].astype("Int64")
            return frame

        for batch in batches:
            for doc_id, text in zip(batch["doc_id"], batch["text"], strict=True):
                text = text if isinstance(text, str) else ""
                doc_id = int(doc_id) if isinstance(doc_id, str) else None
                raw = text.translate(_DROP).encode("utf-8", "surrogatepass")
                digest, second, content = hashlib.sha256(raw).digest()[:digest_bytes], hashlib.md5(raw).digest(), squeeze(raw)
                found = groups.setdefault(digest, [])
                mine = next((g for g in found if g[0] == content), None)
                if mine is None:
                    found.append([content, len(text), doc_id, 1, second])
                    held += len(content) + 200
                else:
                    mine[3] += 1
                    if (len(text), mine[2] is None, -(doc_id or 0)) > (mine[1], doc_id is None, -(mine[2] or 0)):
                        mine[1], mine[2] = len(text), doc_id
            if held > LOCAL_BYTES:
                yield rows()
                groups.clear()
                held = 0
        if groups:
            yield rows()
        groups.clear()
        give_back()

    return combine


def _merge(groups: DataFrame, *keys: str) -> DataFrame:
    """One stage: groups of equal content (all of it is compared) become one, and the best of their winners wins."""
    best = F.max(F.struct(F.col("win_len"), F.col("win_id").isNotNull().alias("known"), (-F.col("win_id")).alias("less"))).alias("best")
    merged = groups.groupBy(*keys, "second", "content").agg(best, F.sum("n").alias("n"))
    return merged.select(*keys, "second", "content", F.col("best.win_len").alias("win_len"), (-F.col("best.less")).alias("win_id"), "n")


def _plain(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Groups with their content as text again."""
    import zstandard

    unpack = zstandard.ZstdDecompressor().decompress
    for batch in batches:
        yield batch.assign(content=[unpack(x).decode("utf-8", "surrogatepass") for x in batch["content"]])
    give_back()


def duplicate_groups(docs: DataFrame, digest_bytes: int = 32, salts: int = SALTS) -> DataFrame:
    """Groups of more than one equal text: digest, content, the row that stays, and the number of rows."""
    local = in_batches(docs.select(F.col("doc_id").cast("string").alias("doc_id"), "text")).mapInPandas(_local_groups(digest_bytes, salts), _LOCAL)
    salted = _merge(local, "digest", "salt")
    merged = _merge(salted.drop("salt"), "digest").filter("n > 1")
    several = merged.select("digest", "content", F.col("win_id").cast("string").alias("keep_id"), "win_len", F.col("n").alias("group_size"))
    plain = several.mapInPandas(_plain, "digest binary, content string, keep_id string, win_len long, group_size long")
    return plain.withColumn("keep_id", F.col("keep_id").cast("long"))


def exact_duplicates(docs: DataFrame, digest_bytes: int = 32, carry: list[str] | None = None) -> DataFrame:
    """Per document: doc_id, keep_id, group_size, kept and the digest of its normalised text (and the carried columns as _row)."""
    groups = keep_table(duplicate_groups(docs, digest_bytes)).select(F.col("digest").alias("_digest"), "content", "keep_id", "win_len", "group_size")
    rows = docs.select(
        F.struct(*[F.col(f"`{c}`") for c in (carry or ["doc_id"])]).alias("_row"),
        F.col("doc_id").alias("_own"),
        normalised(F.col("text")).alias("_content"),
        F.length(F.coalesce(F.col("text"), F.lit(""))).alias("_len"),
    ).withColumn("text_sha256", F.sha2("_content", 256))
    same = (F.expr(f"substring(unhex(text_sha256), 1, {digest_bytes})") == F.col("_digest")) & (F.col("_content") == F.col("content"))
    own = F.col("_own")
    alone = F.col("group_size").isNull()
    found = rows.join(groups, same, "left").select(
        "_row",
        own.alias("doc_id"),
        F.when(alone, own).otherwise(F.col("keep_id")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        (alone | (own.eqNullSafe(F.col("keep_id")) & (F.col("_len") == F.col("win_len")))).alias("_best"),
        "text_sha256",
        F.monotonically_increasing_id().alias("_at"),
    )
    found = keep_table(found)
    # Rows that have the winner's id and length are counted, so that one of them stays; groups with several of them are rare.
    ties = found.filter("_best and group_size > 1").groupBy("text_sha256", "group_size").agg(F.count(F.lit(1)).alias("_n"), F.min("_at").alias("_first")).filter("_n > 1")
    tied = found.join(ties.select("text_sha256", "group_size", "_first"), ["text_sha256", "group_size"], "left")
    kept = F.col("_best") & F.coalesce(F.col("_at") == F.col("_first"), F.lit(True))
    return tied.select("_row", "doc_id", "keep_id", "group_size", kept.alias("kept"), "text_sha256")


def drop_exact_duplicates(docs: DataFrame) -> DataFrame:
    """One row of each group, with all its columns."""
    kept = exact_duplicates(docs, carry=docs.columns).filter("kept")
    return kept.select(*[F.col(f"_row.`{c}`") for c in docs.columns])
