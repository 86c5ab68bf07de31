"""Jaccard similarity join of documents' word shingles by PartEnum signatures, down to connected components.

Sets of like size (a size band) see the domain of shingles in the same partitions, each of PARTS parts. Two sets of Jaccard
similarity 0.75 or more differ in at most d = (|s| + |t|) / 7 shingles, so of any d / (ERRORS + 1) + 1 partitions at least one holds no more than ERRORS
differing shingles, and there some subset of PARTS - ERRORS parts is the same in both. A set therefore signs, partition by partition in one
order that holds for all, with every subset of PARTS - ERRORS parts: a signature is what the set has in them. Nothing is no signature,
so a partition counts only if all of its subsets hold something, and a set goes on until enough partitions count; what both sets have gone
through holds a common signature, whichever goes further. Sets near the upper end of a band also sign for the next band. A set for
which too few partitions count goes through all of them and signs by single shingles too, as do all others like it, so no similar pair
is ever lost.

Shingles which many documents share (a licence line, a quoted passage) lie in no partition, and among single shingles they come last: only
sets that hold little else sign by them. Which shingles, and which signatures, are frequent is fitted on a sample of at most SAMPLE
documents; that decides where work is done, never what is found.

All sets that share a signature share its leader, so the clusters of leaders hold every pair that may be similar. Clusters are cut
into units of bounded size. There, parity bits of all sets (a bit for each shingle, which can't differ in more places than the sets
themselves) tell which may be similar to any other; those are compared whole, and only links that join something come out. Of a
cluster of several units, the sets that aren't yet in its main component then meet the other members in units as well, so
large groups of near copies, joined by then, cost nothing more, and no pair across components stays untried.

Signatures travel packed, in buckets of about BUCKET of them, which a task reads one after the other, and of a signature it keeps only the
leader; frequent ones don't travel at all: tasks propose leaders for them, and sets look theirs up. So no group is ever gathered. Where sets
that share a rare signature mostly share a frequent one as well, as near copies do, the others join that one's cluster, which holds all of
them then; so a large group of near copies stays one cluster.

Defined results: words are lower-cased in A-Z only; a null or blank text has no shingles and links with nothing; fewer
than five words make one shingle; equal sets are one set, represented by its smallest doc_id; rows that repeat a doc_id
get a row each; a row with null doc_id is its own component, null; an empty table gives no rows; only doc_id and text are read.
Shingles and sets are compared by 64-bit hashes.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tupleforge.llm.common import WordBatch, give_back, in_batches, keep_table, mix64, none_texts, run_hashes, span_hashes, text_batches

#: Words of a shingle, and the least similarity as a ratio NUM / DEN.
SHINGLE, NUM, DEN = 5, 75, 100
#: Size bands are powers of this; parts of a partition, and differing shingles that a partition may hold; shingles of a partition, about, for the
#: largest sets of a band.
BAND, PARTS, ERRORS, HOLDS = 2, 2, 1, 5.0
#: Subsets of the parts of a partition that sign.
SUBSETS = tuple(combinations(range(PARTS), PARTS - ERRORS))
#: Documents on which it is fitted what is frequent, at most; characters of one of them, at most; and the share of them from which it is.
SAMPLE, SAMPLE_CHARS, FREQUENT = 4_096, 200_000, 0.005
#: Sets whose signatures a task remembers to have made, at most; making them again does no harm.
REMEMBERED = 200_000
#: Frequent signatures that a set is known by where it shares rare ones, at most.
TAGS = 4
#: Signatures of a bucket, about; those that a task packs at once; and those that it takes together before it puts down what is settled.
BUCKET, PACKED, TAKEN = 500_000, 1_000_000, 4_000_000
#: Sets of a unit within which all pairs are tried.
UNIT = 256


class ShingleSets:
    """Sorted distinct shingle hashes of the texts of a batch, end to end in `items`; text i has items[bounds[i]:bounds[i + 1]]."""

    def __init__(self, texts: list[str | None]):
        words = WordBatch(texts, lower=True)
        runs = run_hashes(words.hashes, SHINGLE)
        found, sizes = [], np.zeros(len(texts), dtype=np.int64)
        for i, (lo, hi) in enumerate(zip(words.first[:-1], words.first[1:], strict=True)):
            if hi - lo >= SHINGLE:
                own = np.sort(runs[lo : hi - SHINGLE + 1])
                own = own[np.concatenate(([True], own[1:] != own[:-1]))]
            elif hi > lo:
                own = span_hashes(words.hashes[lo:hi], np.array([0]), np.array([hi - lo]))
            else:
                continue
            sizes[i] = len(own)
            found.append(own)
        self.sizes, self.items = sizes, np.concatenate(found) if found else np.empty(0, dtype=np.uint64)
        self.bounds = np.concatenate(([0], np.cumsum(sizes)))
        self.filled = np.flatnonzero(sizes)
        self.contents = mix64(self.items)
        sums = np.add.reduceat(self.contents, self.bounds[self.filled]) if len(self.filled) else np.empty(0, dtype=np.uint64)
        #: One 64-bit identity of each set that isn't empty, as signed longs, in the order of `filled`.
        self.keys = mix64(sums + mix64(sizes[self.filled].astype(np.uint64))).view(np.int64)

    def parities(self) -> list[bytes]:
        """For each set of `filled`, as many bits as its size rounded up to a power of 2 (64 at least): the parity of its items that
        hash to each bit. Sets that differ in d items differ in d bits at most, also after the halves of the longer are folded."""
        n = self.sizes[self.filled]
        bits = np.maximum(64, 1 << np.ceil(np.log2(np.maximum(n, 1))).astype(np.int64))
        begin = np.concatenate(([0], np.cumsum(bits)))
        place = np.repeat(begin[:-1], n) + (self.contents & np.repeat(bits - 1, n).astype(np.uint64)).astype(np.int64)
        packed = np.packbits((np.bincount(place, minlength=begin[-1]) & 1).astype(np.uint8), bitorder="little").tobytes()
        return [packed[lo // 8 : hi // 8] for lo, hi in zip(begin[:-1], begin[1:], strict=True)]


def partitions_of(band: np.ndarray) -> np.ndarray:
    """Partitions of a size band."""
    return (np.power(BAND, band + 1) / HOLDS).astype(np.uint64) + np.uint64(2)


class Signatures:
    """Signatures of all sets of a batch: `values`, and in `owner` the place in `filled` of the set that each is of."""

    def __init__(self, sets: ShingleSets, frequent: np.ndarray | None = None):
        n = sets.sizes[sets.filled]
        home = np.floor(np.log(np.maximum(n, 1)) / np.log(BAND) + 1e-9).astype(np.int64)
        most = n * DEN // NUM
        top = BAND ** (home + 1) - 1
        upper = np.flatnonzero(most > top)
        warm = np.isin(sets.items, frequent) if frequent is not None and len(frequent) else np.zeros(len(sets.items), dtype=bool)
        values, owners = [], []
        enough = np.ones(len(n), dtype=bool)
        for which, band, largest in ((np.arange(len(n)), home, np.minimum(most, top)), (upper, home[upper] + 1, most[upper])):
            if not len(which):
                continue
            quota = (n[which] + largest) * (DEN - NUM) // (DEN + NUM) // (ERRORS + 1) + 1
            value, of, counted = self._of_band(sets, which, band, quota, warm)
            values.append(value)
            owners.append(which[of])
            enough[which] &= counted >= quota
        short = np.flatnonzero(~enough)
        if len(short):
            at, owner = _stretches(sets.bounds[sets.filled[short]], n[short])
            order = np.lexsort((sets.items[at], warm[at], owner))
            place = np.arange(len(at)) - np.repeat(np.cumsum(n[short]) - n[short], n[short])
            chosen = order[place < np.repeat(n[short] + (-n[short] * NUM) // DEN + 1, n[short])]
            values.append(mix64(sets.items[at[chosen]] + np.uint64(0x632BE59BD9B4E019)))
            owners.append(short[owner[chosen]])
        self.values = np.concatenate(values) if values else np.empty(0, dtype=np.uint64)
        self.owner = np.concatenate(owners) if owners else np.empty(0, dtype=np.int64)

    @staticmethod
    def _of_band(sets: ShingleSets, which: np.ndarray, band: np.ndarray, quota: np.ndarray, warm: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(signatures, index in `which` of each one's set, partitions that count) of sets that sign for a band."""
        at, owner = _stretches(sets.bounds[sets.filled[which]], sets.sizes[sets.filled[which]])
        rare = ~warm[at]
        at, owner = at[rare], owner[rare]
        if not len(at):
            return np.empty(0, dtype=np.uint64), np.empty(0, dtype=np.int64), np.zeros(len(which), dtype=np.int64)
        # Items are sorted, and so are their partitions and parts.
        place = (sets.items[at] >> np.uint64(32)) * partitions_of(band)[owner]
        first, part = place >> np.uint64(32), (place & np.uint64(0xFFFFFFFF)) * np.uint64(PARTS) >> np.uint64(32)
        new_first = np.concatenate(([True], (first[1:] != first[:-1]) | (owner[1:] != owner[:-1])))
        begins = np.flatnonzero(np.concatenate(([True], new_first[1:] | (part[1:] != part[:-1]))))
        sums = np.add.reduceat(sets.contents[at], begins)
        row = np.cumsum(new_first)[begins] - 1
        rows = int(row[-1]) + 1
        held, holds = np.zeros((rows, PARTS), dtype=np.uint64), np.zeros((rows, PARTS), dtype=bool)
        held[row, part[begins].astype(np.int64)] = sums
        holds[row, part[begins].astype(np.int64)] = True
        heads = np.flatnonzero(new_first)
        of, number = owner[heads], first[heads]
        counts = holds.sum(1) > ERRORS
        before = np.cumsum(counts) - counts
        starts = np.flatnonzero(np.concatenate(([True], of[1:] != of[:-1])))
        before -= np.repeat(before[starts], np.diff(np.concatenate((starts, [rows]))))
        used = before < quota[of]
        tag = (band[of] + 1).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + number * np.uint64(0xD1342543DE82EF95)
        values, owners = [], []
        for i, subset in enumerate(SUBSETS):
            chosen = used & holds[:, subset].any(1)
            values.append(mix64(held[:, subset].sum(1, dtype=np.uint64) + mix64(tag + np.uint64(i)))[chosen])
            owners.append(of[chosen])
        return np.concatenate(values), np.concatenate(owners), np.bincount(of, weights=counts, minlength=len(which)).astype(np.int64)


def _stretches(starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Indices of stretches of an array, and the number of the stretch that each belongs to."""
    owner = np.repeat(np.arange(len(starts)), sizes)
    return np.arange(len(owner)) + np.repeat(starts - (np.cumsum(sizes) - sizes), sizes), owner


def _listed_shingles(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for part in text_batches(batches):
        yield pd.DataFrame({"x": ShingleSets(none_texts(part["text"])).items.view(np.int64)})


def _listed_signatures(frequent):
    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in text_batches(batches):
            yield pd.DataFrame({"x": Signatures(ShingleSets(none_texts(part["text"])), frequent.value).values.view(np.int64)})

    return rows


def frequent_of(docs: DataFrame, most: int = SAMPLE, share: float = FREQUENT):
    """Broadcast sorted arrays of the shingles, and of the signatures (with their places by frequency, from 1), that stand in `share` of a
    sample of documents, of which there can't be more than the sample has divided by the share; and how many buckets hold all signatures."""
    context = docs.sparkSession.sparkContext
    n = docs.count()
    some = docs.filter(F.coalesce(F.length("text"), F.lit(0)) <= SAMPLE_CHARS).filter(F.pmod(F.xxhash64("doc_id", "text"), F.lit(max(1, -(-n // most)))) == 0)
    sample = keep_table(some.select("text"))
    least = max(8, int(share * min(n, most)))

    def listed(function) -> tuple[np.ndarray, np.ndarray]:
        counted = sample.mapInPandas(function, "x long").groupBy("x").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least).toPandas()
        found, counts = counted["x"].to_numpy(dtype=np.int64).view(np.uint64), counted["n"].to_numpy(dtype=np.int64)
        order = np.argsort(found)
        place = np.empty(len(found), dtype=np.int32)
        place[np.lexsort((found[order], -counts[order]))] = np.arange(1, len(found) + 1)
        return found[order], place

    shingles = context.broadcast(listed(_listed_shingles)[0])
    signatures = context.broadcast(listed(_listed_signatures(shingles)))
    chars = docs.agg(F.sum(F.length("text"))).first()[0] or 0
    return shingles, signatures, max(1, -(-chars // (10 * BUCKET)))


_ROWS = "doc_id string, set long, n long, parity binary, often array<long>, score int, bucket int, sets binary, tags binary, counts binary, sigs binary"


def _packed(values: np.ndarray, keys: np.ndarray, tags: np.ndarray, buckets: int, owner: np.ndarray | None = None) -> pd.DataFrame:
    """Signatures dealt into buckets, in each by set: the sets, their tags if any has one, how many signatures each has there, and 32 bits of
    every signature. `owner` is the place of each one's set in `keys` and `tags`; without it, each has a place of its own."""
    owner = np.arange(len(values)) if owner is None else owner
    bucket = ((values >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)).astype(np.min_scalar_type(buckets))
    low = values.astype(np.uint32)
    order = np.argsort(bucket, kind="stable")
    bucket, low, owner = bucket[order], low[order], owner[order]
    del order
    heads = np.flatnonzero(np.concatenate(([True], (bucket[1:] != bucket[:-1]) | (owner[1:] != owner[:-1]))))
    key, known = keys[owner[heads]], tags[owner[heads]]
    counts = np.diff(np.concatenate((heads, [len(owner)]))).astype(np.uint32)
    edges = np.flatnonzero(np.concatenate(([True], bucket[1:] != bucket[:-1]))) if len(bucket) else np.empty(0, dtype=np.int64)
    ends = np.concatenate((edges[1:], [len(bucket)])).astype(np.int64)
    first, last = np.searchsorted(heads, edges), np.searchsorted(heads, ends)
    rows = [
        (int(bucket[lo]), key[i:j].tobytes(), known[i:j].tobytes() if known[i:j].any() else b"", counts[i:j].tobytes(), low[lo:hi].tobytes())
        for lo, hi, i, j in zip(edges, ends, first, last, strict=True)
    ]
    return pd.DataFrame(rows, columns=["bucket", "sets", "tags", "counts", "sigs"])


def _documents(frequent, hot, buckets: int):
    """A row for each document: its set's key, size and parities, and its frequent signatures with how many those are; and packed rows of
    all other signatures of the sets that a task meets."""

    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: set[int] = set()
        values, owners, keys, known_by, held, met = [], [], [], [], 0, 0

        def flush() -> pd.DataFrame:
            packed = _packed(np.concatenate(values), np.concatenate(keys), np.concatenate(known_by), buckets, np.concatenate(owners))
            return packed.assign(doc_id=None, set=None, n=None, parity=None, often=None, score=None)[_ROW_NAMES]

        for part in text_batches(batches):
            sets = ShingleSets(none_texts(part["text"]))
            own = pd.array([None] * len(part), dtype="Int64")
            own[sets.filled] = sets.keys
            parities, often = (np.full(len(part), None, dtype=object) for _ in range(2))
            parities[sets.filled] = sets.parities()
            known = part["doc_id"].notna().to_numpy()
            new = np.zeros(len(sets.filled), dtype=bool)
            for i, (at, key) in enumerate(zip(sets.filled, sets.keys.tolist(), strict=True)):
                if known[at] and key not in seen:
                    new[i] = True
                    if len(seen) < REMEMBERED:
                        seen.add(key)
            signatures = Signatures(sets, frequent.value)
            mine = new[signatures.owner]
            value, owner = signatures.values[mine], signatures.owner[mine]
            order = np.argsort(owner, kind="stable")
            value, owner = value[order], owner[order]
            often_all, places = hot.value
            warm = np.isin(value, often_all)
            scores = np.bincount(owner[warm], minlength=len(sets.filled))
            # Of each set's frequent signatures the most frequent ones are its tags.
            place = places[np.searchsorted(often_all, value[warm])] if warm.any() else np.empty(0, dtype=np.int32)
            by_place = np.lexsort((place, owner[warm]))
            nth = np.arange(len(place)) - np.repeat(np.cumsum(scores) - scores, scores)
            tags = np.zeros((len(sets.filled), TAGS), dtype=np.int32)
            tags[owner[warm][by_place][nth < TAGS], nth[nth < TAGS]] = place[by_place][nth < TAGS]
            bounds = np.searchsorted(owner[warm], np.arange(len(sets.filled) + 1))
            listed = value[warm].view(np.int64)
            for i in np.flatnonzero(scores):
                often[sets.filled[i]] = listed[bounds[i] : bounds[i + 1]]
            score = np.zeros(len(part), dtype=np.int32)
            score[sets.filled] = scores
            yield pd.DataFrame({"doc_id": part["doc_id"].to_numpy(), "set": own, "n": sets.sizes, "parity": parities, "often": often, "score": score, "bucket": None, "sets": None, "tags": None, "counts": None, "sigs": None})
            values.append(value[~warm])
            owners.append((owner[~warm] + met).astype(np.uint32))
            keys.append(sets.keys)
            known_by.append(tags)
            held += len(values[-1])
            met += len(sets.keys)
            if held > PACKED:
                yield flush()
                values, owners, keys, known_by, held, met = [], [], [], [], 0, 0
        if held:
            yield flush()
        del values, owners, keys, known_by, seen
        give_back()

    return rows


_ROW_NAMES = [c.strip().split(" ")[0] for c in _ROWS.split(",")]


class Rows:
    """Signatures in a bucket: `sig`, and `owner`, the place of its set in the tables `key` and `tags`; and for those whose group met before,
    where the group went: `to` is its leader (0), a tag, or undecided (-1)."""

    def __init__(self, sig: np.ndarray, owner: np.ndarray, to: np.ndarray, key: np.ndarray, tags: np.ndarray):
        self.sig, self.owner, self.to, self.key, self.tags = sig, owner, to, key, tags

    @staticmethod
    def unpacked(sets: bytes, tags: bytes, counts: bytes, sigs: bytes) -> Rows:
        key, n = np.frombuffer(sets, dtype=np.int64), np.frombuffer(counts, dtype=np.uint32)
        known = np.frombuffer(tags, dtype=np.int32).reshape(-1, TAGS) if tags else np.zeros((len(key), TAGS), dtype=np.int32)
        sig = np.frombuffer(sigs, dtype=np.uint32)
        return Rows(sig, np.repeat(np.arange(len(key), dtype=np.uint32), n), np.full(len(sig), -1, dtype=np.int32), key, known)

    @staticmethod
    def joined(parts: list[Rows]) -> Rows:
        before = np.cumsum([0] + [len(p.key) for p in parts[:-1]]).astype(np.uint32)
        sig, to, key, tags = (np.concatenate([getattr(p, name) for p in parts]) for name in ("sig", "to", "key", "tags"))
        return Rows(sig, np.concatenate([p.owner + at for p, at in zip(parts, before, strict=True)]), to, key, tags)

    def __getitem__(self, which: np.ndarray) -> Rows:
        return Rows(self.sig[which], self.owner[which], self.to[which], self.key, self.tags)

    def alone(self) -> Rows:
        """The same rows, with tables of their own sets only."""
        used, place = np.unique(self.owner, return_inverse=True)
        return Rows(self.sig, place.astype(np.uint32), self.to, self.key[used], self.tags[used])


def _settled(rows: Rows, leading: np.ndarray) -> tuple[Rows, pd.DataFrame]:
    """Where the rows' groups go, and (leader, set) for sets that are to follow; of each group one row is left, that of its leader.

    The smallest set of a group leads it, so groups that are nearly the same, as those of near copies are, mostly have one leader.
    """
    rows = rows[np.lexsort((rows.key[rows.owner], rows.to < 0, rows.sig))]  # rows of groups that met before stand first
    key = rows.key[rows.owner]
    new = np.concatenate(([True], rows.sig[1:] != rows.sig[:-1])) if len(rows.sig) else np.empty(0, dtype=bool)
    heads = np.flatnonzero(new)
    size = np.diff(np.concatenate((heads, [len(new)])))
    group = (np.cumsum(new) - 1).astype(np.int32)
    to = rows.to[heads]
    # Of a group that meets now, the tag that most of its sets have, if several have one; else its smallest set leads it.
    several = (size > 1) & (to < 0)
    to[several] = 0
    # Rows of one set stand side by side in such a group, and the tags of a set differ.
    once = np.flatnonzero(several[group] & np.concatenate((new[:1], new[1:] | (key[1:] != key[:-1]))))
    once = once[rows.tags.any(1)[rows.owner[once]]]
    if len(once):
        met = (group[once].astype(np.int64)[:, None] << 32 | rows.tags[rows.owner[once]])[rows.tags[rows.owner[once]] > 0]
        met, counts = np.unique(met, return_counts=True)
        of = met >> 32
        order = np.lexsort((counts, of))
        best = order[np.concatenate((of[order][1:] != of[order][:-1], [True]))]
        best = best[counts[best] > 1]
        to[of[best]] = (met[best] & 0xFFFFFFFF).astype(np.int32)
    goes = to[group]
    lead = rows.key[rows.owner[heads]]
    follows = np.flatnonzero((goes == 0) & (lead[group] != key))
    joins = np.flatnonzero(goes > 0)
    joins = joins[~(rows.tags[rows.owner[joins]] == goes[joins][:, None]).any(1)]
    pairs = pd.DataFrame({"leader": np.concatenate((lead[group[follows]], leading[goes[joins] - 1])), "set": np.concatenate((key[follows], key[joins]))})
    left = rows[heads].alone()
    left.to = to
    return left, pairs.drop_duplicates()


def _bucket_pairs(leading):
    def pairs(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """From packed rows sorted by bucket: (leader, set) for every signature that several sets have. What is settled is put down, once for
        each bucket and TAKEN signatures; of the signatures so far only one row each is kept."""
        leaders = leading.value[2]
        now, waiting, held = None, [Rows.unpacked(b"", b"", b"", b"")], 0
        for frame in batches:
            for bucket, *packed in zip(frame["bucket"], frame["sets"], frame["tags"], frame["counts"], frame["sigs"], strict=True):
                if bucket != now or held > TAKEN:
                    left, found = _settled(Rows.joined(waiting), leaders)
                    yield found
                    waiting, held = [left] if bucket == now else waiting[:0] + [Rows.unpacked(b"", b"", b"", b"")], 0
                    now = bucket
                waiting.append(Rows.unpacked(*packed))
                held += len(waiting[-1].sig)
        yield _settled(Rows.joined(waiting), leaders)[1]
        del waiting
        give_back()

    return pairs


def _proposed_leaders(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """For each frequent signature that a task meets, the set with most of them."""
    best: dict[int, tuple[int, int]] = {}
    for frame in batches:
        for key, often, score in zip(frame["set"], frame["often"], frame["score"], strict=True):
            mine = (int(score), int(key))
            for sig in often:
                if best.get(sig, mine) <= mine:
                    best[sig] = mine
    yield pd.DataFrame({"sig": list(best), "score": [x[0] for x in best.values()], "set": [x[1] for x in best.values()]}, dtype="int64")


def _hot_pairs(leading):
    def pairs(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sigs, leaders, _ = leading.value
        for frame in batches:
            found = [np.unique(leaders[np.searchsorted(sigs, np.asarray(often, dtype=np.int64))]) for often in frame["often"]]
            keys = np.repeat(frame["set"].to_numpy(dtype=np.int64), [len(x) for x in found])
            lead = np.concatenate(found) if found else np.empty(0, dtype=np.int64)
            yield pd.DataFrame({"leader": lead, "set": keys})

    return pairs


def signature_pairs(rows: DataFrame, hot) -> DataFrame:
    """(leader, set) for all sets that share a signature with another."""
    often = rows.filter("often is not null").select("set", "often", "score")
    # As many rows as there are frequent signatures, which the sample bounds.
    best = often.mapInPandas(_proposed_leaders, "sig long, score long, set long").groupBy("sig").agg(F.max(F.struct("score", "set")).alias("best"))
    found = best.select("sig", F.col("best.set").alias("leader")).toPandas().sort_values("sig")
    sigs, leaders = found["sig"].to_numpy(dtype=np.int64), found["leader"].to_numpy(dtype=np.int64)
    values, places = hot.value
    by_place = np.zeros(len(values), dtype=np.int64)
    by_place[places[np.searchsorted(values, sigs.view(np.uint64))] - 1] = leaders
    leading = rows.sparkSession.sparkContext.broadcast((sigs, leaders, by_place))
    packed = rows.filter("bucket is not null").select("bucket", "sets", "tags", "counts", "sigs")
    rare = packed.repartitionByRange("bucket").sortWithinPartitions("bucket").mapInPandas(_bucket_pairs(leading), "leader long, set long")
    return rare.union(often.mapInPandas(_hot_pairs(leading), "leader long, set long")).filter("set <> leader")


def _similar_pairs(items: list[np.ndarray], apart: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Similar pairs among the sets of one unit, or those of them whose values in `apart` differ."""
    sizes = np.array([len(x) for x in items])
    value, row = np.concatenate(items), np.repeat(np.arange(len(items)), sizes)
    order = np.argsort(value, kind="stable")
    value, row = value[order], row[order]
    same = np.zeros(len(items) ** 2, dtype=np.int64)
    at, far = np.arange(len(value) - 1), 1
    while len(at := at[value[at] == value[at + far]]):
        same += np.bincount(row[at] * len(items) + row[at + far], minlength=len(same))
        far += 1
        at = at[at + far < len(value)]
    met = np.flatnonzero(same)
    one, two = met // len(items), met % len(items)
    linked = DEN * same[met] >= NUM * (sizes[one] + sizes[two] - same[met])
    if apart is not None:
        linked &= apart[one] != apart[two]
    return list(zip(one[linked].tolist(), two[linked].tolist(), strict=True))


def _unit_links(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """From texts sorted by unit: links that join what is similar within each unit, no more than a unit has sets."""

    def links(unit: list[tuple]) -> tuple[list[int], list[int]]:
        texts, wanted, labels = (list(x) for x in zip(*unit, strict=True))
        sets = ShingleSets(texts)
        mine = {}
        for i, key in zip(sets.filled, sets.keys, strict=True):
            if wanted[i] == key:  # a doc_id may stand on several texts
                mine.setdefault(key, (sets.items[sets.bounds[i] : sets.bounds[i + 1]], labels[i]))
        if len(mine) < 2:
            return [], []
        keys = list(mine)
        apart = None if labels[0] is None else np.array([label for _, label in mine.values()])
        parent = list(range(len(keys)))
        for i, j in _similar_pairs([x for x, _ in mine.values()], apart):
            while parent[i] != i:
                i = parent[i]
            while parent[j] != j:
                j = parent[j]
            parent[max(i, j)] = min(i, j)
        joined = [i for i in range(len(keys)) if parent[i] != i]
        return [int(keys[parent[i]]) for i in joined], [int(keys[i]) for i in joined]

    unit: list[tuple] = []
    now = None
    for frame in batches:
        labels = frame["label"].astype(object).where(frame["label"].notna(), None)
        a, b = [], []
        for key, text, own, label in zip(zip(frame["leader"], frame["block"], frame["part"], strict=True), none_texts(frame["text"]), frame["set"], labels, strict=True):
            if key != now and unit:
                found = links(unit)
                a += found[0]
                b += found[1]
                unit = []
            now = key
            unit.append((text, own, label))
        yield pd.DataFrame({"a": a, "b": b}, dtype="int64")
    if unit:
        a, b = links(unit)
        yield pd.DataFrame({"a": a, "b": b}, dtype="int64")


def _maybe_similar(sizes: np.ndarray, parities: list[bytes], apart: np.ndarray | None) -> np.ndarray:
    """Which sets of a unit differ from some other in few enough bits of parity to be similar to it."""
    length = np.array([len(x) // 8 for x in parities])
    found = np.zeros(len(sizes), dtype=bool)
    for words in np.unique(length):
        own, longer = np.flatnonzero(length == words), np.flatnonzero(length == 2 * words)
        bits = np.stack([np.frombuffer(parities[i], dtype=np.uint64) for i in own])
        rows, others = own, bits
        if len(longer):
            twice = np.stack([np.frombuffer(parities[i], dtype=np.uint64) for i in longer])
            rows, others = np.concatenate((own, longer)), np.concatenate((bits, twice[:, :words] ^ twice[:, words:]))
        for at, (i, mine) in enumerate(zip(own, bits, strict=True)):
            if at + 1 == len(rows):
                break
            partner = rows[at + 1 :]
            differ = np.bitwise_count(others[at + 1 :] ^ mine).sum(1, dtype=np.int64)
            near = (DEN + NUM) * differ <= (DEN - NUM) * (sizes[i] + sizes[partner])
            if apart is not None:
                near &= apart[partner] != apart[i]
            if near.any():
                found[i] = True
                found[partner[near]] = True
    return found


def _hopeful(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """From rows sorted by unit: those whose set may be similar to another of the unit. Nothing similar is dropped."""
    rest: pd.DataFrame | None = None
    unit = ["leader", "block", "part"]

    def kept(rows: pd.DataFrame) -> pd.DataFrame:
        keys = rows[unit].to_numpy(dtype=np.int64)
        begins = np.flatnonzero(np.concatenate(([True], (keys[1:] != keys[:-1]).any(axis=1))))
        sizes, parities, labels = rows["n"].to_numpy(), rows["parity"].tolist(), rows["label"].to_numpy(dtype=np.float64, na_value=np.nan)
        codes = rows["label"].astype("Int64")
        keep = np.zeros(len(rows), dtype=bool)
        for lo, hi in zip(begins, [*begins[1:], len(rows)], strict=True):
            if hi - lo > 1:
                apart = None if np.isnan(labels[lo]) else codes.iloc[lo:hi].to_numpy(dtype=np.int64)
                keep[lo:hi] = _maybe_similar(sizes[lo:hi], parities[lo:hi], apart)
        return rows.loc[keep, [*unit, "set", "label"]]

    for frame in batches:
        frame["label"] = frame["label"].astype("Int64")
        rows = frame if rest is None else pd.concat((rest, frame), ignore_index=True)
        last = (rows[unit] == rows[unit].iloc[-1]).all(axis=1).to_numpy() if len(rows) else np.zeros(0, dtype=bool)
        rest = rows[last]
        if not last.all():
            yield kept(rows[~last].reset_index(drop=True))
    if rest is not None and len(rest):
        yield kept(rest.reset_index(drop=True))


def _links_of_units(units: DataFrame, parities: DataFrame, sets: DataFrame, texts: DataFrame) -> DataFrame:
    """Links found in units (leader, block, part, set, label) of bounded size: parities choose, whole sets decide."""
    unit = ["leader", "block", "part"]
    sized = units.join(parities, "set").repartition(*unit).sortWithinPartitions(*unit)
    hopeful = keep_table(sized.select(*unit, "set", "label", "n", "parity").mapInPandas(_hopeful, "leader long, block int, part int, set long, label long"))
    chosen = hopeful.select("set").distinct().join(sets, "set")
    chosen_texts = keep_table(texts.join(chosen, "doc_id").select("set", "text"))
    filled = hopeful.join(chosen_texts, "set").repartition(*unit).sortWithinPartitions(*unit)
    return keep_table(filled.select(*unit, "set", "label", "text").mapInPandas(_unit_links, "a long, b long"))


def components(links: DataFrame) -> DataFrame:
    """(set, label) for each end of the links (a, b): the smallest set that links reach.

    Labels fall to the least label among neighbours, then jump to their label's label, so chains shorten by doubling.
    """
    both = keep_table(links.union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    labels = keep_table(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("label")).withColumnRenamed("a", "set"))
    while True:
        near = both.join(labels.select(F.col("set").alias("b"), "label"), "b").groupBy(F.col("a").alias("set")).agg(F.min("label").alias("least"))
        fallen = labels.join(near, "set").select("set", F.col("label").alias("was"), F.least("label", "least").alias("label"))
        # A label is a set itself, and its own label may have fallen: follow it once.
        ahead = labels.select(F.col("set").alias("label"), F.col("label").alias("next"))
        labels = keep_table(fallen.join(ahead, "label", "left").select("set", "was", F.least("label", "next").alias("label")))
        if labels.filter("label <> was").isEmpty():
            return labels.select("set", "label")
        labels = labels.select("set", "label")


def linked_documents(docs: DataFrame) -> DataFrame:
    """Per document: doc_id, n_shingles, and component_id, the smallest doc_id that links reach, itself included."""
    texts = in_batches(docs.select("doc_id", "text"))
    as_text = texts.select(F.col("doc_id").cast("string").alias("doc_id"), "text")  # pandas would round large ids beside nulls
    frequent, hot, buckets = frequent_of(in_batches(texts))
    made = as_text.mapInPandas(_documents(frequent, hot, buckets), _ROWS)
    whole = keep_table(made.withColumn("doc_id", F.col("doc_id").cast("long")))
    rows = whole.filter("bucket is null")
    of_docs = rows.select("doc_id", "set", "n")
    sets = of_docs.filter("set is not null and doc_id is not null").groupBy("set").agg(F.min("doc_id").alias("doc_id"))
    parities = rows.filter("set is not null and doc_id is not null").select("set", "n", "parity").dropDuplicates(["set"])
    # Everything that shares a signature shares its leader: clusters of leaders hold all pairs that may be similar.
    pairs = keep_table(signature_pairs(whole, hot).distinct())
    sizes = keep_table(pairs.groupBy("leader").agg(F.ceil((F.count(F.lit(1)) + 1) / UNIT).cast("int").alias("blocks")))
    placed = pairs.join(sizes, "leader").select("leader", "set", "blocks", F.pmod(F.xxhash64("set"), "blocks").cast("int").alias("block"))
    leading = sizes.select("leader", F.col("leader").alias("set"), "blocks", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"))
    placed = keep_table(placed.union(leading))
    no_label = F.lit(None).cast("long").alias("label")
    links = _links_of_units(placed.select("leader", "block", F.lit(0).alias("part"), "set", no_label), parities, sets, texts)
    labels = components(links)
    # Clusters of several blocks: what isn't yet in the cluster's main component meets all members of other components.
    large = placed.filter("blocks > 1").dropDuplicates(["leader", "set"])
    large = keep_table(large.join(labels, "set", "left").withColumn("label", F.coalesce("label", "set")))
    counts = large.groupBy("leader", "label").agg(F.count(F.lit(1)).alias("n"))
    shares = counts.groupBy("leader").agg(F.max(F.struct("n", "label")).alias("main"), F.sum("n").alias("all")).filter("all > main.n")
    shares = keep_table(shares.select("leader", F.col("main.label").alias("main"), F.ceil((F.col("all") - F.col("main.n")) / UNIT).cast("int").alias("parts")))
    rest = large.join(shares, "leader")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    apart = rest.filter("label <> main").select("leader", every("blocks").alias("block"), F.pmod(F.xxhash64("set", F.lit(1)), "parts").cast("int").alias("part"), "set", "label")
    whole = rest.select("leader", "block", every("parts").alias("part"), "set", "label")
    units = keep_table(apart.union(whole).distinct())
    labels = components(links.union(_links_of_units(units, parities, sets, texts)))
    # Written tables on both sides: a component of a third of all sets is split by adaptive execution.
    linked = keep_table(labels.join(sets, "set").select("set", "doc_id", "label"))
    smallest = keep_table(linked.groupBy("label").agg(F.min("doc_id").alias("component_id")))
    roots = keep_table(linked.join(smallest, "label").select("set", "component_id"))
    of_sets = keep_table(sets.join(roots, "set", "left").select("set", F.coalesce("component_id", "doc_id").alias("component_id")))
    return of_docs.join(of_sets, "set", "left").select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))


def one_of_each_group(docs: DataFrame) -> DataFrame:
    """One row of each component, that with the smallest doc_id; all columns unchanged.

    Where a doc_id is null or repeated, rows are numbered in the order of doc_id (nulls last) and linked by these numbers.
    """
    rows, key = docs, "doc_id"
    n, distinct = docs.agg(F.count(F.lit(1)), F.count_distinct("doc_id")).first()
    if distinct < n:
        rows, key = keep_table(docs.orderBy(F.asc_nulls_last("doc_id")).withColumn("_at", F.monotonically_increasing_id())), "_at"
    roots = linked_documents(rows.select(F.col(key).alias("doc_id"), "text")).filter("doc_id = component_id").select(F.col("doc_id").alias("_root"))
    return rows.join(roots, rows[key] == roots["_root"], "left_semi").select(*[F.col(f"`{c}`") for c in docs.columns])
