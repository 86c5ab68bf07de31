"""Byte-level BPE encoding and decoding of whole texts, with tree concatenation for long ones.

A text longer than a leaf is encoded by halves, down to leaves, and neighbours are joined pairwise up the tree. A join encodes a
window around it anew, between places where a word begins whatever stands further away, and the window grows until the tokens that
each side has in it are those that the side gives alone: from there on both sides agree exactly. Text that is long without such
places is joined word by word, and a word of any length token by token: halves are encoded apart, and the window of tokens around
the join grows until its first and last tokens stand beside their neighbours as the encoder itself would put them. Leaves of texts
of more than LONG characters go to tasks of their own.

Defined results: a null text is an empty one, without ids; a special token's string in a text is that token, as the
tokenizers library has it; rows that repeat a doc_id get a row each; an empty table gives no rows; columns besides doc_id
and text are carried only if asked for.
"""

from __future__ import annotations

import json
import re
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tupleforge.llm.common import give_back, in_batches, keep_table, none_texts

#: Fixed value: how this vocabulary's library splits text into words before it merges bytes.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Characters of a leaf within a task; of a text whose leaves go to other tasks, and of such a leaf.
LEAF, LONG, TASK_LEAF = 2_048, 50_000, 12_500
#: Bytes of a leaf within a word.
LONG_WORD = 256
#: Places where a word begins in any context: a space between two letters or digits.
_SURE = re.compile(r"(?<=[^\W_]) (?=[^\W_])")


def default_vocabulary() -> str:
    from tupleforge import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class Codec:
    """Encoder and decoder of one vocabulary, given as the text of its tokenizers file."""

    def __init__(self, source: str):
        import regex
        import tiktoken

        spec = json.loads(source)
        model, added = spec["model"], spec["added_tokens"]
        if model["type"] != "BPE" or spec["pre_tokenizer"]["type"] != "ByteLevel" or spec["normalizer"] or spec["pre_tokenizer"]["add_prefix_space"]:
            raise ValueError("not a plain byte-level BPE vocabulary")
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
        hidden = [b for b in range(256) if b not in set(shown)]
        byte_of = {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}
        self.special = {t["content"]: t["id"] for t in added if t["special"]}
        ranks = {bytes(byte_of[c] for c in token): i for token, i in model["vocab"].items() if token not in self.special}
        merged = [model["vocab"]["".join(m if isinstance(m, list) else m.split(" "))] for m in model["merges"]]
        if merged != sorted(merged):
            raise ValueError("ids don't follow the order of merges")
        self.core = tiktoken.Encoding("own", pat_str=SPLIT, mergeable_ranks=ranks, special_tokens=self.special)
        self.bytes_of = {i: b for b, i in ranks.items()} | {i: t.encode() for t, i in self.special.items()}
        self.names = [str(i) for i in range(max(self.bytes_of) + 1)]
        self.words = regex.compile(SPLIT)
        self.cut = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None

    def encode(self, text: str) -> list[int]:
        ids: list[int] = []
        for section, part in enumerate(self.sections(text)):
            ids += [self.special[part]] if section % 2 else self.tree(part) if self.regular(part) else self.assemble(self.leaf(0, part[at : at + LEAF]) for at in range(0, len(part), LEAF))
        return ids

    def regular(self, text: str) -> bool:
        """Whether a text has sure places in every stretch of a leaf's length."""
        if len(text) <= LEAF:
            return True
        places = np.fromiter((m.start() for m in _SURE.finditer(text)), dtype=np.int64)
        return bool((np.diff(np.concatenate(([0], places, [len(text)]))) <= LEAF // 4).all())

    def tree(self, text: str) -> list[int]:
        """Tokens of plain text: halves apart, then joined."""
        if len(text) <= LEAF:
            return self.core.encode_ordinary(text)
        half = len(text) // 2
        return self.concatenate(text, half, self.tree(text[:half]), self.tree(text[half:]))

    def concatenate(self, text: str, at: int, left: list[int], right: list[int]) -> list[int]:
        """Tokens of a text from those of its parts before and after a place."""
        reach, alone = 32, self.core.encode_ordinary
        while True:
            a = max((m.start() for m in _SURE.finditer(text, max(0, at - reach - LEAF), max(0, at - reach))), default=0)
            found = _SURE.search(text, at + reach)
            b = found.start() if found else len(text)
            tail, head = alone(text[a:at]), alone(text[at:b])
            if left[len(left) - len(tail) :] == tail and right[: len(head)] == head:
                return left[: len(left) - len(tail)] + alone(text[a:b]) + right[len(head) :]
            reach *= 4

    def decode(self, ids: list[int]) -> str:
        return self.core.decode(ids, errors="replace")

    # -- long texts

    def sections(self, text: str) -> list[str]:
        """Plain text and special tokens in turn."""
        return self.cut.split(text) if self.cut else [text]

    def leaves(self, text: str) -> Iterator[tuple[int, str]]:
        """(section, piece): pieces of one section belong together; special tokens are sections of their own."""
        for section, part in enumerate(self.sections(text)):
            for at in range(0, len(part), TASK_LEAF):
                yield section, part[at : at + TASK_LEAF] if section % 2 == 0 else part
                if section % 2:
                    break

    def leaf(self, section: int, piece: str) -> Encoded:
        if section % 2:
            return Encoded(section, piece, np.array([len(piece)]), np.array([1]), [self.special[piece]])
        words = self.words.findall(piece)
        ids: list[int] = []
        counts = np.empty(len(words), dtype=np.int64)
        for i, word in enumerate(words):
            own = self.word(word)
            counts[i] = len(own)
            ids += own
        return Encoded(section, piece, np.fromiter(map(len, words), dtype=np.int64, count=len(words)), counts, ids)

    def word(self, word: str) -> tuple[int, ...] | list[int]:
        return self._cached(word) if len(word) < 64 else self.unsplit(word.encode("utf-8"))

    @lru_cache(maxsize=50_000)  # noqa: B019  one codec lives as long as its worker
    def _cached(self, word: str) -> tuple[int, ...]:
        return tuple(self.core._encode_single_piece(word.encode("utf-8")))

    def unsplit(self, data: bytes) -> list[int]:
        """Tokens of one word of any length: halves apart, then joined."""
        if len(data) <= LONG_WORD:
            return self.core._encode_single_piece(data)
        half = len(data) // 2
        return self.join_tokens(self.unsplit(data[:half]), self.unsplit(data[half:]))

    def beside(self, a: int, b: int) -> bool:
        """Whether the encoder itself puts these two tokens side by side."""
        return self.core._encode_single_piece(self.bytes_of[a] + self.bytes_of[b]) == [a, b]

    def join_tokens(self, left: list[int], right: list[int]) -> list[int]:
        reach = 4
        while True:
            i, j = max(0, len(left) - reach), min(len(right), reach)
            window = self.core._encode_single_piece(b"".join(self.bytes_of[t] for t in [*left[i:], *right[:j]]))
            if (i == 0 or self.beside(left[i - 1], window[0])) and (j == len(right) or self.beside(window[-1], right[j])):
                return left[:i] + window + right[j:]
            reach *= 2

    def join(self, left: Encoded, right: Encoded) -> Encoded:
        """Both sides as one: a window around the join is split anew until it meets a boundary of the right side."""
        back = max(0, len(left.lengths) - 3)  # the last words may end otherwise, and a contraction may begin two words back
        begin = int(left.lengths[:back].sum())
        tail = left.text[begin:]
        ends = np.cumsum(right.lengths)
        reach = 64
        while True:
            whole = reach >= len(right.text)
            text = tail + right.text[:reach]
            words = self.words.findall(text)
            lengths = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
            bounds = np.cumsum(lengths) - len(tail)
            firm = bounds if whole else bounds[: max(0, len(bounds) - 3)]
            common = firm[(firm >= 0) & np.isin(firm, np.concatenate(([0], ends)))]
            if len(common):
                at = int(common[0])
                break
            reach *= 4
        new = int(np.searchsorted(bounds, at)) + 1
        old = int(np.searchsorted(ends, at, side="right"))
        ids: list[int] = []
        counts = []
        for word in words[:new]:
            own = self.word(word)
            counts.append(len(own))
            ids += own
        before, after = int(left.counts[:back].sum()), int(right.counts[:old].sum())
        return Encoded(
            left.section,
            left.text + right.text,
            np.concatenate((left.lengths[:back], lengths[:new], right.lengths[old:])),
            np.concatenate((left.counts[:back], np.array(counts, dtype=np.int64), right.counts[old:])),
            left.ids[:before] + ids + right.ids[after:],
        )

    def assemble(self, leaves: Iterator[Encoded]) -> list[int]:
        """Ids of a text from its leaves in order."""
        sections: dict[int, list[Encoded]] = {}
        for leaf in leaves:
            sections.setdefault(leaf.section, []).append(leaf)
        out: list[int] = []
        for section in sorted(sections):
            level = sections[section]
            while len(level) > 1:
                level = [self.join(*level[i : i + 2]) if i + 1 < len(level) else level[i] for i in range(0, len(level), 2)]
            out += level[0].ids
        return out


class Encoded:
    """A stretch of text with the lengths of its words, their numbers of tokens, and the tokens."""

    def __init__(self, section: int, text: str, lengths: np.ndarray, counts: np.ndarray, ids: list[int]):
        self.section, self.text, self.lengths, self.counts, self.ids = section, text, lengths, counts, [int(i) for i in ids]


_CODECS: dict[int, Codec] = {}


def codec_of(source: str) -> Codec:
    key = hash(source)
    if key not in _CODECS:
        _CODECS.clear()
        _CODECS[key] = Codec(source)
    return _CODECS[key]


#: What becomes of a text's ids: the codec and the ids in, values of columns out.
Finish = Callable[[Codec, list[int]], tuple]


def ids_and_text(codec: Codec, ids: list[int]) -> tuple:
    return len(ids), ids, codec.decode(ids)


def _short(source, finish: Finish, names: list[str], carry: list[str]):
    def encode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        codec = codec_of(source.value)
        for frame in batches:
            rows = [finish(codec, codec.encode(t) if t else []) for t in none_texts(frame["_text"])]
            out = frame[carry].reset_index(drop=True)
            yield pd.concat([out, pd.DataFrame(rows, columns=names)], axis=1)
        give_back()

    return encode


def _leaves(source):
    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        codec = codec_of(source.value)
        for frame in batches:
            for key, text in zip(frame["_key"], frame["_text"], strict=True):
                found = list(codec.leaves(text))
                yield pd.DataFrame({"_key": key, "_at": range(len(found)), "_section": [s for s, _ in found], "_piece": [p for _, p in found]})

    return cut


def _encode_leaves(source):
    def encode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        codec = codec_of(source.value)
        for frame in batches:
            done = [codec.leaf(s, p) for s, p in zip(frame["_section"], frame["_piece"], strict=True)]
            yield frame.assign(_lengths=[x.lengths for x in done], _counts=[x.counts for x in done], _ids=[x.ids for x in done])

    return encode


def _assemble(source, finish: Finish, names: list[str]):
    def join(frame: pd.DataFrame) -> pd.DataFrame:
        codec = codec_of(source.value)
        columns = frame.sort_values("_at")[["_section", "_piece", "_lengths", "_counts", "_ids"]]
        ids = codec.assemble(Encoded(s, p, np.asarray(n), np.asarray(c), i) for s, p, n, c, i in columns.itertuples(index=False, name=None))
        return pd.DataFrame([(frame["_key"].iloc[0], *finish(codec, ids))], columns=["_key", *names])

    return join


def encode_documents(docs: DataFrame, finish: Finish = ids_and_text, schema: str = "n_tokens long, ids array<int>, decoded string", carry: list[str] | None = None, vocabulary: str | None = None) -> DataFrame:
    """Every document with the columns that `finish` makes of its ids; `carry` names input columns to keep (doc_id)."""
    spark = in_batches(docs).sparkSession
    carry = carry if carry is not None else ["doc_id"]
    with open(vocabulary or default_vocabulary(), encoding="utf-8") as file:
        source = spark.sparkContext.broadcast(file.read())
    names = [c.strip().split(" ")[0] for c in schema.split(",")]
    # Carried columns pass through Python as text: with nulls beside them, pandas would round large numbers.
    texts = docs.select(*[F.col(f"`{c}`").cast("string").alias(c) for c in carry], F.col("text").alias("_text"))
    kept = ", ".join(f"`{c}` string" for c in carry)
    short = texts.filter(f"_text is null or length(_text) <= {LONG}").mapInPandas(_short(source, finish, names, carry), f"{kept}, {schema}")
    long = texts.filter(f"length(_text) > {LONG}").withColumn("_key", F.sha2("_text", 256))
    pieces = long.select("_key", "_text").dropDuplicates(["_key"]).mapInPandas(_leaves(source), "_key string, _at long, _section int, _piece string")
    leaf = "_key string, _at long, _section int, _piece string, _lengths array<int>, _counts array<int>, _ids array<int>"
    spread = pieces.repartition("_key", "_at").mapInPandas(_encode_leaves(source), leaf)
    # Written, so that copies of one long text in many documents are split by adaptive execution.
    joined = keep_table(spread.groupBy("_key").applyInPandas(_assemble(source, finish, names), f"_key string, {schema}"))
    long_done = long.drop("_text").join(joined, "_key").select(*[F.col(f"`{c}`") for c in carry], *names)
    kinds = dict(docs.dtypes)
    return short.union(long_done).select(*[F.col(f"`{c}`").cast(kinds[c]).alias(c) for c in carry], *names)
