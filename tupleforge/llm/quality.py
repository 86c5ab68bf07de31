"""A quality classifier: a byte-level convolutional network, trained and applied in numpy.

Bytes become short vectors, and each step of bytes also tells how much of it repeats what stood a few bytes before; learned filters run over the whole document in steps of a few bytes; their responses
are max-pooled over overlapping chunks; the largest and the smallest chunk maximum of each filter go through a small
dense layer to one probability. Pooling both ways lets the network see junk in one chunk of an otherwise clean text, and
text that lacks what every clean chunk has.

The network is fitted on at most SAMPLE labelled documents of at most SAMPLE_CHARS characters, those with the smallest hashes of their
doc_id. Scoring reads every whole text: a long one in tiles of whole chunks, of which only the running maxima stay, so memory is
bounded whatever the length.

Defined results: a null text is an empty one and gets a score as any other; a document with contradicting labels, or whose rows differ
in text, is left out of the sample; without labelled rows of both kinds the score is the share of label 1 smoothed towards a half; rows that repeat a
doc_id get a row each; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tupleforge.llm.common import give_back, in_batches, none_texts, text_batches

#: Labelled documents that the network is fitted on, at most, and characters of one of them, at most.
SAMPLE, SAMPLE_CHARS = 4_000, 200_000
#: Bytes of a step, steps of a filter, values of a byte's vector, filters, hidden units.
STEP, SPAN, DIM, FILTERS, HIDDEN = 4, 4, 8, 32, 16
#: Steps of a chunk, and from one chunk to the next.
CHUNK, HOP = 160, 112
#: Passes over the sample, at least; passes are added until there are UPDATES updates, up to a limit.
EPOCHS, UPDATES, MOST_EPOCHS, RATE, SEED = 14, 900, 60, 0.01, 11
#: Characters that are scored at once, bytes from which a text is scored in tiles, and chunks of a tile.
BATCH, LONG, TILE = 200_000, 262_144, 256
#: A byte counts as repeating if it and RUN - 1 bytes before it equal those some distance before, up to FAR.
RUN, FAR = 12, 24
#: A document is of label 1 from this score on.
KEEP = 0.3


def held_out(doc_id: Column, folds: int = 5, fold: int = 0) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % folds == fold, F.lit(False))


class Layout:
    """Bytes of several texts laid out in steps, with the chunks of each text."""

    def __init__(self, texts: list[str | None]):
        parts = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
        steps = np.array([max(SPAN, -(-len(p) // STEP) + 1) for p in parts])
        self.begin = np.concatenate(([0], np.cumsum(steps + SPAN)))
        data = bytearray(int(self.begin[-1] + SPAN) * STEP)
        for at, p in zip(self.begin, parts, strict=False):
            data[at * STEP : at * STEP + len(p)] = p
        self.bytes = np.frombuffer(bytes(data), dtype=np.uint8)
        self.repeats = repeating(self.bytes).reshape(-1, STEP).mean(1, dtype=np.float32)
        starts, ends, self.chunks_of = [], [], np.empty(len(parts) + 1, dtype=np.int64)
        for i, (at, n) in enumerate(zip(self.begin, steps, strict=False)):
            self.chunks_of[i] = len(starts)
            places = n - SPAN + 1
            last = max(0, places - CHUNK)
            own = list(range(0, last, HOP)) + [last]
            starts += [at + s for s in own]
            ends += [at + min(s + CHUNK, places) for s in own]
        self.chunks_of[-1] = len(starts)
        self.bounds = np.stack((starts, ends), axis=1).ravel()


def repeating(data: np.ndarray) -> np.ndarray:
    """Whether each byte ends a run that repeats the bytes at one of the distances from 2 to FAR before."""
    out = np.zeros(len(data), dtype=bool)
    for far in range(2, min(FAR, len(data) - RUN) + 1):
        same = data[far:] == data[:-far]
        held = 1
        while held < RUN:
            step = min(held, RUN - held)
            same = same[step:] & same[:-step]
            held += step
        out[len(data) - len(same) :] |= same
    return out & (data != 0)


class Network:
    def __init__(self, seed: int = SEED):
        rng = np.random.default_rng(seed)
        f32 = np.float32
        self.p = {
            "emb": (rng.normal(size=(256, DIM)) * 0.5).astype(f32),
            "conv": (rng.normal(size=(SPAN, STEP * DIM + 1, FILTERS)) / np.sqrt(SPAN * STEP * DIM) * 2).astype(f32),
            "w1": (rng.normal(size=(2 * FILTERS, HIDDEN)) / np.sqrt(2 * FILTERS)).astype(f32),
            "b1": np.zeros(HIDDEN, dtype=f32),
            "w2": (rng.normal(size=HIDDEN) / np.sqrt(HIDDEN)).astype(f32),
            "b2": np.zeros(1, dtype=f32),
        }
        self.shift = np.zeros(2 * FILTERS, dtype=f32)
        self.scale = np.ones(2 * FILTERS, dtype=f32)

    def responses(self, layout: Layout) -> np.ndarray:
        """Filter responses at each step."""
        blocks = np.concatenate((self.p["emb"][layout.bytes].reshape(-1, STEP * DIM), layout.repeats[:, None]), axis=1)
        wide = blocks @ np.concatenate(list(self.p["conv"]), axis=1)
        n = len(blocks) - SPAN + 1
        out = wide[:n, :FILTERS].copy()
        for k in range(1, SPAN):
            out += wide[k : k + n, k * FILTERS : (k + 1) * FILTERS]
        return out

    def pooled(self, layout: Layout, out: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Per text: the largest and the (negated) smallest chunk maximum of each filter; and the chunk maxima."""
        chunks = np.maximum.reduceat(out, layout.bounds, axis=0)[::2]
        most = np.maximum.reduceat(chunks, layout.chunks_of[:-1], axis=0)
        least = np.minimum.reduceat(chunks, layout.chunks_of[:-1], axis=0)
        return np.concatenate((most, -least), axis=1), chunks

    def head(self, z: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        hidden = np.maximum((z - self.shift) * self.scale @ self.p["w1"] + self.p["b1"], 0)
        return hidden, hidden @ self.p["w2"] + self.p["b2"]

    def scores(self, texts: list[str | None]) -> np.ndarray:
        if len(texts) == 1 and len(texts[0] or "") * 4 > LONG and len(data := texts[0].encode("utf-8", "surrogatepass")) > LONG:
            z = self.pooled_in_tiles(data)
        else:
            layout = Layout(texts)
            z, _ = self.pooled(layout, self.responses(layout))
        return 1 / (1 + np.exp(-self.head(z)[1].astype(np.float64)))

    def pooled_in_tiles(self, data: bytes) -> np.ndarray:
        """What `pooled` gives for one text, from a run of chunks at a time; each tile also sees the bytes that repetition looks back at."""
        places = -(-len(data) // STEP) + 2 - SPAN
        last = max(0, places - CHUNK)
        starts = np.array([*range(0, last, HOP), last])
        back = -(-(RUN + FAR) // STEP)
        most, least = np.full(FILTERS, -np.inf, dtype=np.float32), np.full(FILTERS, np.inf, dtype=np.float32)
        for own in np.split(starts, range(TILE, len(starts), TILE)):
            end = min(int(own[-1]) + CHUNK, places)
            begin = max(0, int(own[0]) - back)
            steps = end - begin + SPAN - 1
            piece = data[begin * STEP : (begin + steps) * STEP]
            tile = Layout.__new__(Layout)
            tile.bytes = np.frombuffer(piece + bytes(steps * STEP - len(piece)), dtype=np.uint8)
            tile.repeats = repeating(tile.bytes).reshape(-1, STEP).mean(1, dtype=np.float32)
            tile.bounds = np.stack((own - begin, np.minimum(own + CHUNK, places) - begin), axis=1).ravel()
            out = self.responses(tile)
            # reduceat takes no bound at the end of its input
            chunks = np.maximum.reduceat(np.concatenate((out, out[-1:])), tile.bounds, axis=0)[::2]
            most, least = np.maximum(most, chunks.max(0)), np.minimum(least, chunks.min(0))
        return np.concatenate((most, -least))[None]

    def gradients(self, layout: Layout, label: np.ndarray, weight: np.ndarray) -> dict[str, np.ndarray]:
        out = self.responses(layout)
        z, chunks = self.pooled(layout, out)
        hidden, logit = self.head(z)
        d = ((1 / (1 + np.exp(-logit)) - label) * weight / len(label)).astype(np.float32)
        x = (z - self.shift) * self.scale
        g = {"b2": d.sum(keepdims=True), "w2": hidden.T @ d}
        dh = np.outer(d, self.p["w2"]) * (hidden > 0)
        g["b1"], g["w1"] = dh.sum(0), x.T @ dh
        dz = dh @ self.p["w1"].T * self.scale
        # Each pooled value comes from one place of the text: find it, and pass the gradient to its bytes.
        g["conv"], g["emb"] = np.zeros_like(self.p["conv"]), np.zeros_like(self.p["emb"])
        rows, filters, values = [], [], []
        for i in range(len(label)):
            lo, hi = layout.chunks_of[i], layout.chunks_of[i + 1]
            for half, pick in enumerate((chunks[lo:hi].argmax(0), chunks[lo:hi].argmin(0))):
                for chunk in np.unique(pick):
                    own = np.flatnonzero(pick == chunk)
                    s, e = layout.bounds[2 * (lo + chunk)], layout.bounds[2 * (lo + chunk) + 1]
                    rows.append(s + out[s:e, own].argmax(0))
                    filters.append(own)
                    values.append(dz[i, own] if half == 0 else -dz[i, FILTERS + own])
        row, which, value = np.concatenate(rows), np.concatenate(filters), np.concatenate(values).astype(np.float32)
        steps = layout.bytes.reshape(-1, STEP)
        for k in range(SPAN):
            seen = steps[row + k]
            vectors = np.concatenate((self.p["emb"][seen].reshape(len(row), -1), layout.repeats[row + k][:, None]), axis=1) * value[:, None]
            for f in range(FILTERS):
                g["conv"][k, :, f] += vectors[which == f].sum(0)
            back = (self.p["conv"][k][:-1, which].T * value[:, None]).reshape(-1, DIM)
            for j in range(DIM):
                g["emb"][:, j] += np.bincount(seen.ravel(), weights=back[:, j], minlength=256).astype(np.float32)
        return g

    def fit(self, texts: list[str], labels: np.ndarray, seed: int = SEED) -> None:
        rng = np.random.default_rng(seed)
        layouts, order = {}, np.arange(len(texts))
        share = labels.mean()
        weight = np.where(labels == 1, 0.5 / share, 0.5 / (1 - share)).astype(np.float32)
        moment = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in self.p.items()}
        step, size = 0, 32
        groups = [order[i : i + size] for i in range(0, len(order), size)]
        rng.shuffle(groups)
        first = Layout([texts[i] for i in np.concatenate(groups[:8])])
        z, _ = self.pooled(first, self.responses(first))
        self.shift, self.scale = z.mean(0), 1 / (z.std(0) + 1e-3)
        epochs = min(MOST_EPOCHS, max(EPOCHS, -(-UPDATES // len(groups))))
        for epoch in range(epochs):
            rate = RATE * (1 - epoch / epochs) + 0.0005
            for at in rng.permutation(len(groups)):
                own = groups[at]
                if at not in layouts:
                    layouts[at] = Layout([texts[i] for i in own])
                step += 1
                for k, g in self.gradients(layouts[at], labels[own].astype(np.float32), weight[own]).items():
                    m, v = moment[k]
                    m += 0.1 * (g - m)
                    v += 0.01 * (g * g - v)
                    self.p[k] -= (rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-6)).astype(np.float32)


def labelled_sample(docs: DataFrame, labels: DataFrame, name: str, usable: Column, most: int = SAMPLE) -> pd.DataFrame:
    """At most `most` labelled texts, by the hash of their doc_id. Few ids (a bound, not data) go to the scan of texts."""
    ids = (
        labels.filter(usable & F.col("doc_id").isNotNull() & F.col(name).isin(0, 1))
        .groupBy("doc_id")
        .agg(F.min(name).alias("label"), F.max(name).alias("_most"))
        .filter("label = _most")
        .orderBy(F.xxhash64("doc_id"), "doc_id")
        .limit(most)
        .select("doc_id", "label")
    )
    found = docs.filter(F.coalesce(F.length("text"), F.lit(0)) <= SAMPLE_CHARS).select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(ids), "doc_id")
    # One row for each id, put together before anything comes to the driver.
    one = found.groupBy("doc_id", "label").agg(F.min("text").alias("text"), F.max("text").alias("_most")).filter("text = _most").drop("_most")
    return one.toPandas().sort_values("doc_id").reset_index(drop=True)


class Constant:
    """What remains without both labels: one score for all texts."""

    def __init__(self, score: float):
        self.score = score

    def scores(self, texts: list[str | None]) -> np.ndarray:
        return np.full(len(texts), self.score)


def fit_quality(docs: DataFrame, labels: DataFrame, usable: Column, most: int = SAMPLE) -> Network | Constant:
    sample = labelled_sample(docs, labels, "quality", usable, most)
    label = sample["label"].to_numpy(dtype=np.int64)
    if len(set(label)) < 2:
        return Constant((label.sum() + 1) / (len(label) + 2))
    network = Network()
    network.fit(none_texts(sample["text"]), label)
    del sample
    give_back()
    return network


def _scored(model):
    def score(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in text_batches(batches, BATCH):
            yield part.drop(columns="text").assign(score=model.value.scores(none_texts(part["text"])))

    return score


def score_quality(docs: DataFrame, model: Network | Constant) -> DataFrame:
    """Every document's doc_id and score."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    # A doc_id passes through Python as text: with nulls beside it, pandas would round large numbers.
    texts = in_batches(docs.select(F.col("doc_id").cast("string").alias("doc_id"), "text"))
    return texts.mapInPandas(_scored(shared), "doc_id string, score double").withColumn("doc_id", F.col("doc_id").cast("long"))


def keep_good(docs: DataFrame, labels: DataFrame, usable: Column, least: float = KEEP) -> DataFrame:
    """The documents that score at least `least`; rows pass as Arrow records, so no column changes."""
    model = docs.sparkSession.sparkContext.broadcast(fit_quality(docs, labels, usable))

    def keep(batches):
        import pyarrow as pa

        for batch in batches:
            texts = pd.DataFrame({"text": pd.Series(batch.column("text").to_pylist(), dtype=object)})
            scores = [model.value.scores(none_texts(part["text"])) for part in text_batches([texts], BATCH)]
            if scores:
                yield batch.filter(pa.array(np.concatenate(scores) >= least))

    return in_batches(docs).mapInArrow(keep, docs.schema)
