"""Toxicity by way of a noisy channel: disguised words are restored first, and the restored text is scored.

A writer's disguises are a channel from letters to what is seen: digits and signs for letters, letters drawn out, letters
doubled or spaced apart, words in pieces. Each stretch of text that may be disguised becomes a lattice of what could have been meant; the Viterbi path
through it under a character language model (trigram counts over every document of the corpus, each letter a symbol of its own) and the costs of the channel is
what it is restored to. Text without a trace of disguise has one path only and passes unchanged.

The scorer is a short list of words and word beginnings, learned greedily from labelled, restored texts: the best entry by likelihood
ratio is taken, the texts it explains are set aside, and so on until nothing stands out against chance. A text's score
is the chance that at least one of its entries makes it toxic. It is learned from at most SAMPLE labelled documents of at most
SAMPLE_CHARS characters; of labelled texts that share their TWIN smallest word hashes (copies and near copies) one counts, as words of
one much copied text would else look like words of toxic texts.

Defined results: a null text is an empty one; without labels of both kinds the list is empty, and every text gets the
share of toxic labels, smoothed; a document with contradicting labels isn't learned from; rows that repeat a doc_id get a row
each; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import math
import re
from array import array
from collections import Counter, defaultdict
from collections.abc import Iterator
from functools import lru_cache
from heapq import nsmallest

import ahocorasick
import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tupleforge.llm.common import give_back, in_batches, keep_table, none_texts, text_batches

#: Labelled documents that the list is learned from, at most, characters of one of them, at most, and word hashes that tell texts apart.
SAMPLE, SAMPLE_CHARS, TWIN = 20_000, 200_000, 3
#: Characters of labelled texts whose words are listed at once.
SAMPLE_BATCH = 100_000
#: Lengths of word beginnings that may enter the list.
STEMS = (4, 5, 6)
#: Least log-likelihood ratio of an entry over the texts that no entry before it explains.
LEFT_GAIN = 4.0
#: An entry of so many times the least ratio enters whatever else explains its texts.
SURE = 2.5
#: A text is toxic from this score on.
TOXIC = 0.7
#: What a sign may stand for.
SIGNS = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "gb", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "€": "e", "£": "l", "¡": "i", "¢": "c"}
#: Costs, as natural logarithms, of a sign for a letter, of each letter too many, and of a gap within a word.
SIGN_COST, REPEAT_COST, GAP_COST = -1.0, -0.7, -0.4
_LETTER = "a-zà-öø-ÿœßα-ωа-я"
_SIGN = "".join(map(re.escape, SIGNS))
#: Signs that may stand for letters anywhere; an exclamation mark doesn't at the end of a word.
_FIRM = "".join(re.escape(c) for c in SIGNS if c != "!")
#: What may stand in a gap within a word.
_GAP = rf"(?:[^\w\s{_SIGN}]|[ _\u00a0])"
_DOT = rf"(?:[^\w\s'’{_SIGN}]|_)"
#: Stretches that may be disguised: letters spaced apart, pieces of a word with signs between, signs among letters or alone
#: (but no numbers, amounts and runs of one sign), letters drawn out.
_SPACED = rf"(?<![{_LETTER}0-9])(?:[{_LETTER}{_SIGN}]{_GAP}{{1,2}}){{2,}}[{_LETTER}{_SIGN}](?![{_LETTER}0-9])"
_PIECE = rf"[{_FIRM}]*[{_LETTER}][{_LETTER}{_FIRM}]*"
_DOTTED = rf"(?<![{_LETTER}{_SIGN}]){_PIECE}(?:{_DOT}{{1,2}}{_PIECE})+(?![{_LETTER}])"
_PLAIN = rf"(?:[$€£¢+]?[0-9]+[$€£¢+]?|(?P<same>[{_SIGN}])(?P=same)*)(?![{_LETTER}{_SIGN}])"
_SIGNED = rf"(?<![{_LETTER}{_SIGN}])(?!{_PLAIN})(?=[{_LETTER}]*(?:[{_FIRM}]|!+[{_LETTER}{_FIRM}]))[{_LETTER}{_SIGN}]*[{_LETTER}{_FIRM}]"
_DRAWN = rf"[{_LETTER}]*(?P<drawn>[{_LETTER}])(?P=drawn){{2}}[{_LETTER}]*"
DISGUISED = re.compile(f"(?<![{_LETTER}])(?:{_SPACED}|{_DOTTED}|{_SIGNED}|{_DRAWN})")
_WORDS = re.compile(rf"[{_LETTER}]+")
_GAPS = re.compile(_GAP)
#: Bytes of a text for a first look at what may spell an entry: one of each class of letters and signs, and those of gaps.
_CLASS = bytes.maketrans(b"l1|!b6890234@5$7+", b"iiiigggg" + b"ozeaasstt")
_GAP_BYTES = bytes(i for i in range(128) if _GAPS.fullmatch(chr(i)))
#: Letters that are symbols of the language model; after them come white space, other signs, and OTHERS classes of other letters.
_OWN = "abcdefghijklmnopqrstuvwxyzàáâãäåæçèéêëìíîïðñòóôõöøùúûüýþÿœß"
OTHERS = 16
SPACE, SIGN = len(_OWN), len(_OWN) + 1
SYMBOLS = SIGN + 1 + OTHERS


def _symbol(c: str) -> int:
    c = c.lower() if len(c.lower()) == 1 else c
    return _OWN.index(c) if c in _OWN else SPACE if c.isspace() else SIGN + 1 + ord(c) % OTHERS if c.isalpha() else SIGN


#: The symbol of each character of the first plane.
_SYMBOL = np.array([_symbol(chr(i)) for i in range(1 << 16)], dtype=np.int64)
_SYMBOL_OF = _SYMBOL.tolist()
#: Characters that are counted at once.
SLICE = 1 << 19


def _count_trigrams(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    counts = np.zeros(SYMBOLS**3, dtype=np.int64)
    for part in text_batches(batches):
        for text in [" ".join(["", *(t for t in none_texts(part["text"]) if t), ""])]:
            for at in range(0, max(1, len(text) - 2), SLICE):
                codes = np.frombuffer(text[at : at + SLICE + 2].encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
                s = _SYMBOL[np.minimum(codes, 0xFFFF)]
                counts += np.bincount((s[:-2] * SYMBOLS + s[1:-1]) * SYMBOLS + s[2:], minlength=SYMBOLS**3)
    used = np.flatnonzero(counts)
    yield pd.DataFrame({"gram": used, "n": counts[used]})


def language_model(docs: DataFrame) -> np.ndarray:
    """Logarithms of P(third symbol | two before), from trigram counts over all documents; a table of fixed size."""
    counts = np.zeros(SYMBOLS**3)
    rows = docs.select("text").mapInPandas(_count_trigrams, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n")).toPandas()
    counts[rows["gram"].to_numpy(dtype=np.int64)] = rows["n"].to_numpy(dtype=float)
    counts = counts.reshape(SYMBOLS, SYMBOLS, SYMBOLS)
    pairs = counts.sum(0)
    lower = (pairs + 1) / (pairs.sum(1, keepdims=True) + SYMBOLS)
    return np.log((counts + 8 * lower[None]) / (counts.sum(2, keepdims=True) + 8))


class Restorer:
    """Viterbi decoding of disguised stretches under a language model."""

    def __init__(self, model: np.ndarray):
        self.model, self.symbols = array("d", np.ascontiguousarray(model, dtype=np.float64).tobytes()), len(model)
        self._kept = lru_cache(maxsize=100_000)(self._decode)

    def decode(self, seen: str) -> str:
        return self._kept(seen) if len(seen) <= 64 else self._decode(seen)

    def text(self, text: str) -> str:
        return DISGUISED.sub(lambda m: self.decode(m.group()), text.lower())

    @staticmethod
    def lattice(seen: str) -> list[list[tuple[str, float]]]:
        """Slots of a stretch, each with what it may stand for ("" for nothing) and the channel's cost."""
        slots: list[list[tuple[str, float]]] = []
        spaced = re.fullmatch(_SPACED, seen) is not None
        for run in re.finditer(r"(.)\1*", seen):
            c, n = run.group(1), len(run.group())
            letters = SIGNS.get(c, "")
            if not c.isalnum() and not letters:
                slots.append([("", GAP_COST if spaced else 1.5 * GAP_COST), (" ", 0.0 if not spaced else 4 * GAP_COST)])
            elif letters:
                options = [(x * k, SIGN_COST + REPEAT_COST * (n - k)) for x in letters for k in range(1, min(n, 2) + 1)]
                slots.append([*options, (c * n, 0.0)] if n > 1 or c not in "!" else [*options, (c, -0.2)])
            else:
                slots.append([(c * k, REPEAT_COST * (n - k)) for k in range(1, min(n, 3) + 1)] if n > 2 else [(c * n, 0.0)] + ([(c, REPEAT_COST)] if n == 2 else []))
        return slots

    def _decode(self, seen: str) -> str:
        model, n = self.model, self.symbols
        # Of each state the cost of the best path to it, what that path meant last, and the path before; so a stretch of any length takes linear time.
        best: dict[tuple[int, int], tuple[float, str, tuple | None]] = {(SPACE, SPACE): (0.0, "", None)}
        for slot in [*self.lattice(seen), [(" ", 0.0)]]:
            step: dict[tuple[int, int], tuple[float, str, tuple | None]] = {}
            for (a, b), path in best.items():
                for meant, price in slot:
                    x, y, total = a, b, path[0] + price
                    for c in meant:
                        z = _SYMBOL_OF[min(ord(c), 0xFFFF)]
                        total += model[(x * n + y) * n + z]
                        x, y = y, z
                    if (x, y) not in step or step[x, y][0] < total:
                        step[x, y] = (total, meant, path)
            best = step
        path, pieces = max(best.values(), key=lambda p: (p[0], p[1])), []
        while path is not None:
            pieces.append(path[1])
            path = path[2]
        return "".join(reversed(pieces)).rstrip(" ")


class HiddenEntries:
    """Words of a restored text that spell a list entry with letters doubled, in pieces, or with signs that stayed.

    Clean text is full of doubled letters and short words: only what may hide an entry is decoded for those, and the language
    model keeps what is clean. A word of signs that spells an entry, and isn't a number, stands for it.
    """

    def __init__(self, entries: list[str]):
        like = {c: "".join(sign for sign, meant in SIGNS.items() if c in meant) for c in "abcdefghijklmnopqrstuvwxyz"}
        letter = lambda c: f"[{re.escape(c + like.get(c, ''))}]+"
        gap = f"{_GAP}{{0,2}}"
        start = rf"(?<![{_LETTER}0-9])"
        self.spelled: dict[str, list[tuple[str, re.Pattern]]] = defaultdict(list)
        for e in sorted(entries):
            self.spelled[self.squeezed(e)].append((e, re.compile(f"{start}{gap.join(map(letter, e))}(?P<tail>[{_LETTER}]*)(?![0-9])")))
        # One pass over a text finds which entries it may spell, however many there are.
        self.finder = ahocorasick.Automaton()
        for key in filter(None, self.spelled):
            self.finder.add_word(key, key)
        self.finder.make_automaton()

    @staticmethod
    def squeezed(text: str) -> str:
        """Signs and the letters that share one as one symbol, without gaps and repetition: equal for all that may spell an entry."""
        data = np.frombuffer(text.encode("utf-8", "surrogatepass").translate(_CLASS, _GAP_BYTES), dtype=np.uint8)
        return data[np.flatnonzero(np.diff(data, prepend=np.uint8(0)))].tobytes().decode("latin-1")

    def __call__(self, restored: str, decode) -> list[str]:
        found: list[str] = []
        if not len(self.finder):
            return found
        for key, n in sorted(Counter(key for _, key in self.finder.iter(self.squeezed(restored))).items()):
            for entry, pattern in self.spelled[key]:
                for m in pattern.finditer(restored) if n > restored.count(entry) else ():
                    seen = m.group()
                    if seen.startswith(entry):
                        continue
                    stays = not seen.isalpha() and not seen.isdigit() and not _GAPS.search(seen)
                    found.append(entry + m["tail"] if stays else decode(seen))
        return found


def features(restored: str) -> set[str]:
    """Words and word beginnings of a restored text; a beginning ends in a star."""
    words = set(_WORDS.findall(restored))
    return words | {f"{w[:n]}*" for w in words for n in STEMS if len(w) > n}


def _sample_features(model):
    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        restorer = Restorer(model.value)
        for part in text_batches(batches, SAMPLE_BATCH):
            found = [sorted(features(restorer.text(t or ""))) for t in none_texts(part["text"])]
            hashed = lambda own: (hashlib.md5(w.encode()).hexdigest() for w in own if not w.endswith("*"))
            twins = ["".join(nsmallest(TWIN, hashed(own))) or str(i) for i, own in zip(part["doc_id"], found, strict=True)]
            yield pd.DataFrame({"doc_id": part["doc_id"], "label": part["label"], "feature": found, "twin": twins})

    return rows


def _gain(toxic: float, clean: float, base: float) -> float:
    """Log-likelihood ratio of a feature's labels against the base rate, for features that speak for toxicity."""
    n = toxic + clean
    p = toxic / n if n else 0.0
    if p <= max(base, 0.5):
        return 0.0
    return toxic * math.log(p / base) + (clean * math.log((1 - p) / (1 - base)) if clean else 0.0)


def fit_lexicon(docs: DataFrame, labels: DataFrame, usable: Column, model, most: int = SAMPLE) -> tuple[dict[str, float], float]:
    """Entries with their chance of toxicity, and the score of a text without any entry."""
    ids = (
        labels.filter(usable & F.col("doc_id").isNotNull() & F.col("toxic").isin(0, 1))
        .groupBy("doc_id")
        .agg(F.min("toxic").cast("int").alias("label"), F.max("toxic").cast("int").alias("_most"))
        .filter("label = _most")
        .orderBy(F.xxhash64("doc_id"), "doc_id")
        .limit(most)
        .select("doc_id", "label")
    )
    sample = docs.filter(F.coalesce(F.length("text"), F.lit(0)) <= SAMPLE_CHARS).select("doc_id", "text").join(F.broadcast(ids), "doc_id")
    spread = sample.mapInPandas(_sample_features(model), "doc_id long, label int, feature array<string>, twin string")
    spread = spread.groupBy("twin").agg(F.min_by(F.struct("doc_id", "label", "feature"), "doc_id").alias("one")).select("one.*")
    # Counts are taken in Spark; only features that stand out, and where they occur, come to the driver.
    spread = keep_table(spread.select("doc_id", "label", F.explode_outer("feature").alias("feature")).dropDuplicates(["doc_id", "feature"]))
    totals = spread.dropDuplicates(["doc_id"]).agg(F.count(F.lit(1)), F.coalesce(F.sum("label"), F.lit(0))).first()
    n, toxic = float(totals[0]), float(totals[1])
    if not 0 < toxic < n:
        return {}, (toxic + 1) / (n + 2)
    base = toxic / n
    likely = spread.filter("feature is not null").groupBy("feature").agg(F.sum("label").alias("toxic"), F.count(F.lit(1)).alias("n")).filter("toxic >= 3 and toxic > 0.5 * n")
    likely = keep_table(likely)
    least = math.log(max(likely.count(), 2)) + 3.0
    p = F.col("toxic") / F.col("n")
    gain = F.col("toxic") * F.log(p / base) + F.when(F.col("n") > F.col("toxic"), (F.col("n") - F.col("toxic")) * F.log((1 - p) / (1 - base))).otherwise(0.0)
    found = spread.join(likely.filter(p > max(base, 0.5)).filter(gain >= least).select("feature"), "feature").toPandas()
    of: dict[str, dict[int, int]] = defaultdict(dict)
    for feature, doc, label in zip(found["feature"], found["doc_id"], found["label"], strict=True):
        of[feature][doc] = label
    full = {f: Counter(docs_of.values()) for f, docs_of in of.items()}
    chance = lambda f: (full[f][1] + base) / (full[f].total() + 1)
    entries: dict[str, float] = {f: chance(f) for f in of if _gain(full[f][1], full[f][0], base) >= SURE * least and chance(f) > 0.9}
    # What a shorter sure beginning says already isn't said again.
    stems = {f[:-1] for f in entries if f.endswith("*")}
    entries = {f: p for f, p in entries.items() if not any(f[:n] in stems and f != f"{f[:n]}*" for n in STEMS if len(f) > n)}
    explained: set[int] = set()
    while of:
        # What stands out over all texts enters while some texts are left that nothing before it explains.
        counts = {f: Counter(label for doc, label in docs_of.items() if doc not in explained) for f, docs_of in of.items()}
        best = max(counts, key=lambda f: (_gain(counts[f][1], counts[f][0], base), len(f), f))
        if counts[best][1] < 2 or _gain(counts[best][1], counts[best][0], base) < LEFT_GAIN:
            break
        entries[best] = chance(best)
        explained |= set(of.pop(best))
        of = {f: docs_of for f, docs_of in of.items() if any(doc not in explained for doc in docs_of)}
    left = toxic - sum(label for doc, label in {doc: label for doc, label in zip(found["doc_id"], found["label"], strict=True)}.items() if doc in explained)
    return entries, (max(0.0, left) + 0.5) / (n - len(explained) + 1)


def _scored(shared):
    def score(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model, entries, floor = shared.value
        restorer = Restorer(model)
        whole = {e: p for e, p in entries.items() if not e.endswith("*")}
        stems = {e[:-1]: p for e, p in entries.items() if e.endswith("*")}
        spelled = sorted({re.escape(e) for e in [*whole, *stems]}, key=len, reverse=True)
        hidden = HiddenEntries([*whole, *stems])
        probe = re.compile(f"(?<![{_LETTER}])(?:{'|'.join(spelled)})[{_LETTER}]*") if spelled else None
        for frame in batches:
            out = []
            for text in none_texts(frame["text"]):
                clean = 1.0 - floor
                restored = restorer.text(text) if probe and text else ""
                words = set(probe.findall(restored)) if restored else set()
                for meant in hidden(restored, restorer.decode) if restored else ():
                    words.update(probe.findall(meant))
                for word in words:
                    for entry, p in ((word, whole.get(word)), *((word[:n], stems.get(word[:n])) for n in STEMS if len(word) > n)):
                        clean *= 1.0 - (p or 0.0)
                out.append(1.0 - clean)
            yield frame.drop(columns="text").assign(score=out)
        give_back()

    return score


def score_toxicity(docs: DataFrame, labels: DataFrame, usable: Column) -> DataFrame:
    """Every document's doc_id and score."""
    context = in_batches(docs).sparkSession.sparkContext
    model = language_model(docs)
    entries, floor = fit_lexicon(docs, labels, usable, context.broadcast(model))
    shared = context.broadcast((model, entries, floor))
    texts = docs.select(F.col("doc_id").cast("string").alias("doc_id"), "text")  # pandas would round large ids beside nulls
    return texts.mapInPandas(_scored(shared), "doc_id string, score double").withColumn("doc_id", F.col("doc_id").cast("long"))
