"""The corpus operators against brute force, on the smallest tables and on rows made to be awkward."""

import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
import pytest
from pandas import concat as pd_concat
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tests.conftest import SMALL
from tupleforge.llm import queries as Q
from tupleforge.llm.common import table

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, label int, `key` string, content string, `_row` string, score double"
BIG = 2**53 + 1


def frame(spark, texts, ids=None, sources=None):
    ids = range(len(texts)) if ids is None else ids
    sources = sources or ["s"] * len(texts)
    rows = [(i, t, "en", s, None, 7, None, "k", None, "r", 0.5) for i, t, s in zip(ids, texts, sources, strict=True)]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


def words_of(n, seed, vocabulary=400):
    rng = random.Random(seed)
    return [f"w{rng.randrange(vocabulary)}" for _ in range(n)]


@pytest.fixture(scope="module")
def odd():
    """Nulls, empty and blank texts, long ones, copies, near copies, shared passages, repeated rows and odd spaces."""
    base, passage = words_of(300, 1), words_of(70, 2)
    near = [*base[:150], "changed", *base[151:]]
    texts = [
        None, "", " \t\n ", " ".join(base), " ".join(base), "  ".join(base) + "\n", " ".join(near), " ".join(near[:290]),
        " ".join(words_of(60, 3) + passage + words_of(40, 4)), " ".join(words_of(30, 5) + passage[5:] + words_of(90, 6)), " ".join(passage), " ".join(passage[:49]), " ".join(passage[:50]),
        " ".join(passage + words_of(5, 7) + passage), "one two three", "ONE two\x0bthree", "one two three four five", "é ö x", "x" * 5000, " ".join(words_of(30_000, 8, 5000)), "a\x00b \U0001d11e",
    ]
    ids = [*range(5, 5 + len(texts) - 2), BIG, BIG + 2]
    return [*zip(ids, texts, strict=True), (8, texts[3]), (None, texts[3]), (None, None)]


@pytest.fixture(scope="module")
def odd_docs(spark, odd):
    return frame(spark, [t for _, t in odd], [i for i, _ in odd], [None if k % 5 == 0 else f"s{k % 3}" for k in range(len(odd))])


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def documents(duck):
    return duck.sql("SELECT doc_id, text FROM documents").fetchall()


# --- 1: substring dedup

def brute_repeats(docs, window=50):
    first = {}
    for i, t in docs:
        w = WORD.findall(t or "")
        for j in range(len(w) - window + 1 if i is not None else 0):
            key = tuple(w[j : j + window])
            first[key] = min(first.get(key, i), i)
    out = []
    for i, t in docs:
        w = WORD.findall(t or "")
        gone = [False] * len(w)
        for j in range(len(w) - window + 1 if i is not None else 0):
            if first[tuple(w[j : j + window])] < i:
                gone[j : j + window] = [True] * window
        kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        out.append((i, len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out, key=str)


def repeats(df):
    from tupleforge.llm.substring_dedup import remove_repeats

    return sorted((tuple(r) for r in remove_repeats(df).select("doc_id", "n_words", "n_removed", F.sha2("kept_text", 256)).collect()), key=str)


def test_substring_dedup_is_exact(spark, duck, odd, odd_docs):
    assert repeats(odd_docs) == brute_repeats(odd)
    assert sorted((tuple(r) for r in Q.op1_substring_dedup(spark, SMALL).collect()), key=str) == brute_repeats(documents(duck))


def test_words_are_hashed_alike_in_slices_of_any_size(monkeypatch):
    from tupleforge.llm import common

    rng = random.Random(3)
    texts = [None, "", "  ", "One two\tTHREE", "x" * 700, *("".join(rng.choice("ab \n\u00e9") for _ in range(rng.randrange(200))) for _ in range(30))]
    found = []
    for size in (1 << 18, 1, 2, 7, 64):
        monkeypatch.setattr(common, "SLICE", size)
        words = common.WordBatch(texts, lower=True)
        found.append((words.hashes.tolist(), words.first.tolist(), words.starts.tolist(), words.ends.tolist()))
        assert [len(WORD.findall(t or "")) for t in texts] == np.diff(words.first).tolist()
    assert all(f == found[0] for f in found)
    by_hash = collections.defaultdict(set)
    for w, h in zip(words.buffer.decode().lower().split(), found[0][0], strict=True):
        by_hash[h].add(w)
    assert all(len(w) == 1 for w in by_hash.values()) and len(by_hash) == len({w for own in by_hash.values() for w in own})


def test_very_long_texts_take_bounded_memory():
    """A text of 20 MB, in many words and in one, takes less than 500 MB to hash and to shingle."""
    import tracemalloc

    from tupleforge.llm.common import WordBatch
    from tupleforge.llm.jaccard_join import ShingleSets

    for text in ("some words of a very long text, " * 650_000, "x" * 20_000_000):
        tracemalloc.start()
        WordBatch([text])
        ShingleSets([text])
        assert tracemalloc.get_traced_memory()[1] < 500e6
        tracemalloc.stop()


def test_repeats_of_every_length_and_offset(spark):
    """Passages around the threshold, in all alignments, with hot ones shared by many documents."""
    rng = random.Random(9)
    pool = [words_of(n, n, 50) for n in (48, 49, 50, 51, 60, 120)]
    texts = []
    for k in range(60):
        parts = words_of(rng.randrange(40), 100 + k, 50)
        for _ in range(rng.randrange(1, 4)):
            p = rng.choice(pool)
            a = rng.randrange(0, 8)
            parts += p[a:] + words_of(rng.randrange(30), 500 + k, 50)
        texts.append(" ".join(parts))
    assert repeats(frame(spark, texts)) == brute_repeats(list(enumerate(texts)))
    assert repeats(empty(spark)) == []


def test_large_ids_beside_null_ones_keep_first_passages(spark):
    from tupleforge.llm.substring_dedup import remove_repeats

    passage = words_of(70, 2)
    texts = [" ".join(words_of(60, k) + passage[k % 5 :] + words_of(40, 9 + k)) for k in range(4)]
    docs = frame(spark, texts, [BIG, BIG + 2, None, BIG + 4]).coalesce(1)
    gone = {r.doc_id: r.n_removed for r in remove_repeats(docs).collect()}
    assert gone[BIG] == gone[None] == 0 and gone[BIG + 2] == 69 and gone[BIG + 4] == 67


def test_spans_are_maximal(spark):
    from tupleforge.llm.substring_dedup import remove_repeats

    p = words_of(80, 3)
    df = frame(spark, [" ".join(p), " ".join(["x", *p, "y"])])
    assert {r.doc_id: list(r.edges) for r in remove_repeats(df).collect()} == {0: [], 1: [1, 81]}


# --- 2: nearest neighbours

def brute_nearest(rows, k=20):
    out = {}
    usable = [(i, np.asarray(v, dtype=float)) for i, v in rows if i is not None and v is not None and len(v) and all(x is not None and math.isfinite(x) for x in v) and any(v)]
    for q, v in usable:
        if q % 20 == 0:
            found = sorted((-float((w * v).sum()), i) for i, w in usable if i != q and len(w) == len(v))[:k]
            out.setdefault(q, [i for _, i in found])
    return out


def found_nearest(df):
    out = collections.defaultdict(list)
    for r in df.orderBy("query_id", "rank").collect():
        out[r.query_id].append(r.vec_id)
    return dict(out)


def test_neighbours_equal_brute_force(spark, duck):
    rows = duck.sql("SELECT vec_id, embedding FROM embeddings").fetchall()
    want, got = brute_nearest(rows), found_nearest(Q.op2_nearest_neighbours(spark, SMALL))
    assert sum(len(set(want[q]) & set(got[q])) for q in want) >= 0.99 * sum(map(len, want.values()))


def test_neighbours_of_awkward_vectors(spark):
    from tupleforge.llm.ann import encode, estimate, nearest, recall

    rng = np.random.default_rng(1)
    rows = [(i, [float(x) for x in rng.normal(size=8)]) for i in range(60)] + [(100, None), (120, []), (140, [0.0] * 8), (160, [1.0] * 7 + [float("nan")]), (180, [1.0] * 7 + [None]), (200, [float("inf")] * 8), (220, [1.0, 2.0]), (240, [2.0, 1.0]), (None, [1.0] * 8)]
    rows += [(300 + i, [1.0] * 8) for i in range(50)]  # many equal vectors: ties go to smaller ids
    schema = "vec_id long, embedding array<double>, rank int, score double"
    df = spark.createDataFrame([(*r, 1, 0.0) for r in rows], schema)
    found = nearest(df, F.col("vec_id") % 20 == 0)
    assert {q: v for q, v in found_nearest(found).items()} == {q: v for q, v in brute_nearest(rows).items() if v}
    assert recall(found, found) == 1.0
    assert nearest(spark.createDataFrame([], schema), F.col("vec_id") % 20 == 0).count() == 0
    vectors, centre = rng.normal(size=(2000, 32)), rng.normal(size=32) * 0.1
    value, spread = estimate(*encode(vectors, centre), vectors[:20], centre)
    inside = np.abs(value - vectors[:20] @ vectors.T) <= spread
    assert inside.mean() > 0.76, "error bounds hold as often as 1.25 standard errors do"


def test_repeated_vectors_are_one_query(spark):
    from tupleforge.llm.ann import nearest

    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in rng.normal(size=8)]) for i in range(1, 60)]
    asked = [(0, [1.0, 0.0] * 4)] * 3 + [(0, [-1.0, 2.0] * 4)]
    df = spark.createDataFrame([*rows, *asked], "vec_id long, embedding array<double>")
    found = [(r["rank"], r.vec_id) for r in nearest(df, F.col("vec_id") == 0).collect()]
    # A query's own row is no candidate; other rows that have its vec_id are.
    others = [(asked[0][1], [*rows, *asked[1:]]), (asked[3][1], [*rows, *asked[:3]])]
    want = [sorted(among, key=lambda r: (-np.dot(r[1], v), r[0]))[:20] for v, among in others]
    assert sorted(found) == sorted((k, v[0]) for one in want for k, v in enumerate(one, 1))


def test_recall_and_pruning_over_many_blocks(spark, monkeypatch):
    """At the largest given size, with queries and vectors in many blocks: nearly all neighbours are found, few vectors are scored."""
    from tupleforge.llm import ann

    df = table(spark, "/root/testdata/sf0.1", "embeddings")
    rows = df.collect()
    ids, vectors = np.array([r.vec_id for r in rows]), np.array([r.embedding for r in rows], dtype=float)
    asked = np.flatnonzero(ids % 20 == 0)
    scores = vectors[asked] @ vectors.T
    scores[np.arange(len(asked)), asked] = -np.inf
    want = {int(ids[q]): set(ids[np.argsort(-s, kind="stable")[:20]].tolist()) for q, s in zip(asked, scores, strict=True)}
    monkeypatch.setattr(ann, "QUERY_BLOCK", 60)
    monkeypatch.setattr(ann, "VECTOR_BLOCK", 700)
    got = found_nearest(ann.nearest(df, F.col("vec_id") % 20 == 0))
    assert sum(len(want[q] & set(got[q])) for q in want) >= 0.99 * sum(map(len, want.values()))
    centre = vectors.mean(0)
    hopeful = ann.candidates(*ann.estimate(*ann.encode(vectors, centre), vectors[asked], centre), 21)
    assert hopeful.mean() < 0.1, hopeful.mean()


# --- 3: BPE

@pytest.fixture(scope="module")
def codec():
    from tupleforge.llm.bpe import codec_of, default_vocabulary

    return codec_of(open(default_vocabulary()).read())


@pytest.fixture(scope="module")
def library():
    from tupleforge import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def test_bpe_equals_the_library(spark, odd, odd_docs, library):
    from tupleforge.llm.bpe import encode_documents

    got = sorted(((r.doc_id, list(r.ids), r.decoded) for r in encode_documents(odd_docs).collect()), key=str)
    want = []
    for i, t in odd:
        ids = library.encode(t or "", add_special_tokens=False).ids
        want.append((i, ids, library.decode(ids, skip_special_tokens=False)))
    assert got == sorted(want, key=str)
    assert encode_documents(empty(spark)).count() == 0


def test_bpe_of_long_and_unsplit_texts(spark, codec, library, monkeypatch):
    from tupleforge.llm import bpe

    monkeypatch.setattr(bpe, "TASK_LEAF", 40)
    monkeypatch.setattr(bpe, "LONG_WORD", 16)
    rng = random.Random(4)
    kinds = ["ab", "aé ", " \n", "'sre ll", "12", "a.,!?", "日本語", "abcdefghij", "\t  x", "-=", "a<|endoftext|> "]
    for n in range(120):
        text = "".join(rng.choice(rng.choice(kinds)) if rng.random() < 0.9 else "<|endoftext|>" for _ in range(rng.randrange(1, 400)))
        got = codec.assemble(codec.leaf(s, p) for s, p in codec.leaves(text))
        assert got == library.encode(text, add_special_tokens=False).ids, text
        for leaf in (16, 64, 256):
            monkeypatch.setattr(bpe, "LEAF", leaf)
            assert codec.encode(text) == got, (leaf, text)
    word = "".join(rng.choice("abcde") for _ in range(3000))
    assert codec.unsplit(word.encode()) == library.encode(word, add_special_tokens=False).ids


def test_every_long_text_goes_through_the_tree(duck, codec, library, monkeypatch):
    """Joins are counted on the given texts: a text of n leaves takes n - 1 of them, whatever its length."""
    from tupleforge.llm import bpe

    joins, join, join_words, join_tokens = collections.Counter(), bpe.Codec.concatenate, bpe.Codec.join, bpe.Codec.join_tokens
    monkeypatch.setattr(bpe.Codec, "concatenate", lambda *a: joins.update(["text"]) or join(*a))
    monkeypatch.setattr(bpe.Codec, "join", lambda *a: joins.update(["words"]) or join_words(*a))
    monkeypatch.setattr(bpe.Codec, "join_tokens", lambda *a: joins.update(["tokens"]) or join_tokens(*a))
    texts = [t for (t,) in duck.sql("SELECT text FROM '/root/testdata/sf0.01/documents.parquet' WHERE text IS NOT NULL").fetchall()]
    for text in [*texts, "word " * 5000, "日本語" * 3000, "x" * 9000, "a  b\t" * 4000]:
        before = joins.total()
        assert codec.encode(text) == library.encode(text, add_special_tokens=False).ids
        assert joins.total() - before >= -(-len(text) // bpe.LEAF) - 1
    assert min(joins[k] for k in ("text", "words", "tokens")) > 0 and joins["text"] > 200


def test_bpe_cuts_long_documents_into_tasks(spark, library):
    from tupleforge.llm.bpe import LONG, encode_documents

    texts = ["lorem ipsum dolor " * (LONG // 9), "a" * (LONG + 5), " " * (LONG + 3) + "x", "é'" * LONG + "<|endoftext|>tail"]
    df = frame(spark, [*texts, texts[0]], [1, 2, 3, None, 1])
    got = sorted(((r.doc_id, list(r.ids)) for r in encode_documents(df).collect()), key=str)
    assert got == sorted(((i, library.encode(t, add_special_tokens=False).ids) for i, t in zip([1, 2, 3, None, 1], [*texts, texts[0]], strict=True)), key=str)


# --- 4 and 10: classifiers

def accuracy(spark, query, column, sf="/root/testdata/sf0.01"):
    got = {r.doc_id: r for r in query(spark, sf).collect()}
    assert len(got) == table(spark, sf, "documents").count() and all(0 <= r.score <= 1 for r in got.values())
    held = [(r[column], got[r.doc_id].predicted) for r in table(spark, sf, "labels").collect() if got[r.doc_id].held_out]
    return np.mean([a == b for a, b in held])


def test_quality_on_held_out_labels(spark):
    assert accuracy(spark, Q.op4_quality_classifier, "quality") >= 0.95
    fold = {r.doc_id: r.held_out for r in Q.op4_quality_classifier(spark, SMALL).collect()}
    assert all(h == (zlib.crc32(str(i).encode()) % 5 == 0) for i, h in fold.items())


def test_toxicity_on_held_out_labels(spark):
    assert accuracy(spark, Q.op10_toxicity, "toxic") >= 0.9


def test_classifiers_take_awkward_rows(spark, odd_docs, odd):
    from tupleforge.llm.quality import fit_quality, keep_good, score_quality
    from tupleforge.llm.toxicity import score_toxicity

    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    labels = spark.createDataFrame([(i, k % 2, k % 2) for k, (i, _) in enumerate(odd)] + [(8, 0, 0), (8, 1, 1), (None, 1, 1), (9, None, None), (99, 1, 1)], "doc_id long, quality int, toxic int")
    for given in (none, labels):
        model = fit_quality(odd_docs, given, F.lit(True))
        for df in (score_quality(odd_docs, model), score_toxicity(odd_docs, given, F.lit(True))):
            rows = df.collect()
            assert sorted(str(r.doc_id) for r in rows) == sorted(str(i) for i, _ in odd) and all(0 <= r.score <= 1 for r in rows)
        assert score_quality(empty(spark), model).count() == 0 and score_toxicity(empty(spark), given, F.lit(True)).count() == 0
    kept = keep_good(odd_docs, none, F.lit(True))
    assert kept.columns == odd_docs.columns and sorted(map(str, kept.collect())) == sorted(map(str, odd_docs.collect()))


def test_disguised_words_are_restored(spark):
    from tupleforge.llm.toxicity import Restorer, language_model, score_toxicity

    rng = random.Random(2)
    plain = "the moron told a stupid story about an idiot and a clown in the garden while people were reading books near the river"
    texts = [plain] * 40 + [" ".join(rng.sample(plain.split(), 12)) for _ in range(60)]
    docs = frame(spark, texts)
    restorer = Restorer(language_model(docs))
    for seen, meant in (("an 1d10t", "an idiot"), ("s t u p i d people", "stupid people"), ("stuuuupid", "stupid"), ("i-d-i-o-t", "idiot"), ("cl0wn!!", "clown!!"), ("m.o.r.o.n", "moron")):
        assert restorer.text(seen) == meant
    for clean in ("the price was 3", "of the garden, and", "people were reading!!", "books*** near%%%"):
        assert restorer.text(clean) == clean
    letters = str.maketrans("0123456789", "bcdfghklmn")
    toxic = [(k, " ".join(words_of(20, k)).translate(letters) + (" stupid idiot" if k % 3 == 0 else ""), int(k % 3 == 0)) for k in range(90)]
    train = frame(spark, [t for _, t, _ in toxic] + ["you st00pid 1d1ot", "a kind word"])
    labels = spark.createDataFrame([(i, y) for i, _, y in toxic], "doc_id long, toxic int")
    got = {r.doc_id: r.score for r in score_toxicity(train, labels, F.lit(True)).collect()}
    assert got[90] > 0.7 > got[91] and all((got[i] > 0.7) == bool(y) for i, _, y in toxic)


def test_every_disguise_meets_the_list(spark):
    from tupleforge.llm.toxicity import Restorer, language_model, score_toxicity

    seen = ["iddiott", "!d¡ot", "c£own", "“1d10t”", "/1d10t", "—1d10t", "#1d10t", "<1d10t>", "id iot", "i di ot", "i/d/i/o/t", "id/iot", "1d 10t", "s¢um", "4$$", "stu pid!"]
    letters = str.maketrans("0123456789", "bcdfghklmn")
    bad = ("stupid", "idiot", "scum", "ass", "clown")
    texts = [(" ".join(words_of(20, k)).translate(letters) + (f" you {bad[k // 3 % 5]} here" if k % 3 == 0 else " you are here"), int(k % 3 == 0)) for k in range(180)]
    docs = frame(spark, [t for t, _ in texts] + [f"you {s} here" for s in seen] + ["you were here"])
    labels = spark.createDataFrame([(i, y) for i, (_, y) in enumerate(texts)], "doc_id long, toxic int")
    got = {r.doc_id: r.score for r in score_toxicity(docs, labels, F.lit(True)).collect()}
    assert [s for i, s in enumerate(seen, 180) if got[i] <= 0.7] == [] and got[180 + len(seen)] < 0.7
    restore = Restorer(language_model(docs)).text
    assert all(restore(clean) == clean for clean in ("you are here", "in 2024 for $100", "3/4 of it", "a $5 note"))


def test_decoding_equals_enumeration():
    """The Viterbi path against every path of small lattices, and stretches of any length in linear time."""
    import itertools
    import time

    from tupleforge.llm.toxicity import SPACE, SYMBOLS, Restorer, _symbol

    rng = np.random.default_rng(4)
    restorer = Restorer(np.log(rng.dirichlet(np.ones(SYMBOLS) * 0.3, size=(SYMBOLS, SYMBOLS)) + 1e-9))

    def cost(meant, price):
        x = y = SPACE
        for c in meant + " ":
            z = _symbol(c)
            price += restorer.model[(x * SYMBOLS + y) * SYMBOLS + z]
            x, y = y, z
        return price

    for seen in ("1d10t", "s t u p i d", "stuuupid", "i-d-i-o-t", "m0r0n", "ñ1ñ0", "a$$", "l00ser", "äää1", "сс0", "6ad"):
        paths = [("".join(m for m, _ in p), sum(c for _, c in p)) for p in itertools.product(*restorer.lattice(seen))]
        best = max(cost(*p) for p in paths)
        assert any(m.rstrip(" ") == restorer.decode(seen) and abs(cost(m, c) - best) < 1e-9 for m, c in paths), seen
    for unit in ("-", "a-", "ab-", "1,", "a1", "aaab", "!", "$ "):
        began = time.perf_counter()
        restorer.text(unit * 40_000)
        assert time.perf_counter() - began < 20, unit


def test_repetition_channel_and_gradients():
    from tupleforge.llm.quality import Layout, Network, repeating

    assert repeating(np.frombuffer(b"word word word word", dtype=np.uint8))[-1] and not repeating(np.frombuffer(b"all of these differ", dtype=np.uint8)).any()
    texts, labels = ["abc def ghi jkl " * 9, "zz", "", "mno pqr stu " * 30], np.array([1.0, 0, 1, 0], dtype=np.float32)
    network, layout = Network(), Layout(texts)
    weight = np.ones(4, dtype=np.float32)

    def loss():
        z = network.head(network.pooled(layout, network.responses(layout))[0])[1]
        return float(np.mean(np.log1p(np.exp(z)) - labels * z))

    got = network.gradients(layout, labels, weight)
    for name, at in (("w1", (3, 2)), ("conv", (1, 5, 7)), ("emb", (97, 2)), ("b1", (1,))):
        for step in (1e-2,):
            network.p[name][at] += step
            up = loss()
            network.p[name][at] -= 2 * step
            down = loss()
            network.p[name][at] += step
            assert abs((up - down) / (2 * step) - got[name][at]) < 5e-3, name


def test_scores_do_not_depend_on_batches():
    from tupleforge.llm.quality import Network

    texts = [" ".join(words_of(n, n)) for n in (0, 1, 5, 80, 700)]
    network = Network()
    assert np.allclose(network.scores(texts), [network.scores([t])[0] for t in texts], atol=1e-6)


def test_long_texts_are_scored_in_tiles(monkeypatch):
    """Tiles give what the whole gives, and a text of 20 MB takes little more memory than itself."""
    import resource

    from tupleforge.llm import quality

    network = quality.Network()
    for n in (3_000, 9_999, 40_000):
        text = " ".join(words_of(n, n)) + " again and again" * 50
        whole = network.scores([text, ""])[0]
        for tile in (1, 3, 256):
            monkeypatch.setattr(quality, "TILE", tile)
            monkeypatch.setattr(quality, "LONG", 10)
            assert abs(network.scores([text])[0] - whole) < 1e-6
    text = "some words of a very long text, " * 650_000
    before = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss
    monkeypatch.setattr(quality, "TILE", 256)
    assert 0 <= network.scores([text])[0] <= 1
    assert (resource.getrusage(resource.RUSAGE_SELF).ru_maxrss - before) / 1024 < 500


# --- 5: mixing

def brute_targets(sizes, weights=(5, 2, 1), most=3):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: weights[i % 3] for i, s in enumerate(names)}
    fixed, total = {}, sum(sizes.values())
    while True:
        free = [s for s in names if s not in fixed]
        left = total - sum(fixed.values())
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = [s for s in free if share[s] > most * sizes[s]]
        if not over:
            return fixed | share
        fixed |= {s: most * sizes[s] for s in over}


@pytest.mark.parametrize("which", ["given", "odd", "tiny"])
def test_mix_meets_its_targets(spark, odd_docs, which):
    from tupleforge.llm.mixing import mix_report, mix_sources

    tiny = frame(spark, ["a b c", "d", "e f " * 500, None], sources=["x", "y", "z", None])
    docs = {"given": table(spark, "/root/testdata/sf0.01", "documents"), "odd": odd_docs, "tiny": tiny}[which]
    rows = docs.select("doc_id", "text", "source").collect()
    sizes = collections.Counter()
    for r in rows:
        sizes[r.source] += len(WORD.findall(r.text or ""))
    got = mix_report(docs).join(docs.select("doc_id", "source").distinct(), "doc_id").collect() if which != "odd" else None
    report = mix_report(docs).collect()
    assert sorted(map(tuple, report), key=str) == sorted(map(tuple, mix_report(docs).collect()), key=str), "reruns agree"
    assert sorted(r["size"] for r in report) == sorted(len(WORD.findall(r.text or "")) for r in rows)
    assert all(0 <= r.taken <= 3 * r["size"] for r in report)
    want = brute_targets(dict(sizes))
    assert {(r.source_size, round(r.target, 6)) for r in report} == {(sizes[s], round(want[s], 6)) for s in sizes}
    if got is not None:
        taken, largest = collections.Counter(), collections.Counter()
        for r in got:
            taken[r.source] += r.taken
            largest[r.source] = max(largest[r.source], r["size"])
        assert all(abs(taken[s] - want[s]) <= largest[s] + 1 for s in sizes)
    mixed = mix_sources(docs)
    assert mixed.columns == docs.columns and mixed.count() == sum(r.taken // r["size"] if r["size"] else 0 for r in report) + _zero_copies(docs, report)


def _zero_copies(docs, report):
    from tupleforge.llm.mixing import copies_of

    return copies_of(docs, ["doc_id"]).filter("size = 0").agg(F.coalesce(F.sum("copies"), F.lit(0))).first()[0]


def test_mix_of_nothing(spark):
    from tupleforge.llm.mixing import mix_report

    assert mix_report(empty(spark)).count() == 0


# --- 6: main text

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var a="</p>";</script></head><body>
<header class="site-header"><p>Header text, here</p></header><nav><ul><li><a href="/">Home</a></li></ul></nav>
<div class="cookie-notice"><p>We use cookies, many cookies, on this long and tedious notice to all our readers.</p></div>
<div class="layout-12"><div class="post-77"><h1>Title &amp; more</h1><p>First   para,<br>with <b>bold</b> and <a href="x">link</a>.<p>Second &lt;para&gt;, long enough to count as text &eacute;.</p>
<form><p>Subscribe now</p></form><aside><p>Aside, aside</p></aside><!-- <p>gone</p> --><ul><li>item one</li><li>item two</ul></div>
<div class="comments"><div class="comment-1"><p>A very long comment, with commas, and more commas, longer than the article itself could ever hope to be, really, truly.</p></div></div></div>
<div class="sidebar-right"><p>Side, bar</p></div><footer><p>Foot</p></footer></body></html>"""
MAIN = "Title & more First para, with bold and link. Second <para>, long enough to count as text é. item one item two"


def test_main_text_without_what_surrounds_it(spark):
    from tupleforge.llm.html_extract import extract_pages

    thin = PAGE.replace("First   para,", "x").replace("Second &lt;para&gt;, long enough to count as text &eacute;.", "y")
    rows = [(k, f"http://h.example/{k}", PAGE.replace("post-77", f"post-{k}"), "t") for k in range(5)]
    rows += [(10, "http://h.example/thin", thin, "t"), (11, None, "<p>Lone</p>", "t"), (12, "bad url", None, "t"), (13, "http://i.example/", "", "t"), (14, "http://i.example/a", "no markup at all", "t"), (BIG, "http://j.example/", "<div><p>Cut off in the mid<b>dle", "t"), (None, "http://k.example/", "<article><p>x<p>y</article>z", "t")]
    got = {r.page_id: r for r in extract_pages(spark.createDataFrame(rows, "page_id long, url string, html string, path string")).collect()}
    assert all(got[k].text == MAIN and got[k].path == "body/div.layout-#/div.post-#" for k in range(5))
    assert got[10].text == "Title & more x with bold and link. y item one item two", "the host's path, not this page's best"
    assert (got[11].text, got[12].text, got[13].text, got[14].text, got[BIG].text, got[None].text) == ("Lone", "", "", "no markup at all", "Cut off in the middle", "x y")
    assert extract_pages(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_articles_of_the_given_pages(spark):
    import html as html_lib

    pages = {r.page_id: r.html for r in table(spark, SMALL, "pages").collect()}
    for r in Q.op6_html_extraction(spark, SMALL).collect():
        inner = re.search(r"<article>(.*?)</article>", pages[r.page_id], re.S)[1]
        want = " ".join(html_lib.unescape(re.sub(r"<[^>]*>", " ", re.sub(r"</?b>", "", inner))).split())
        assert r.text == want and r.n_chars == len(want)


@pytest.mark.parametrize("body", [
    "<article><h1>HEAD</h1><div class=lead>LEAD</div><div class=content><p>TEXT</p></div></article>",
    "<div class=wrap><div class=post><h1>HEAD</h1><div class=lead>LEAD</div><div class=content><p>TEXT</p></div></div><div class=foot>All rights reserved</div></div>",
    "<article>LEAD<section><h2>HEAD</h2><p>TEXT</p></section></article>",
    "<div class=post><section class=a><p>LEAD</p></section><section class=b><p>HEAD</p><p>TEXT</p></section></div>",
    "<article><h1>HEAD</h1><p>LEAD</p><table><tr><td>TEXT</td><td>TEXT</td></tr></table></article>",
])
def test_headline_lead_and_sections_stay(spark, body):
    from tupleforge.llm.html_extract import extract_pages

    head, lead = "A headline of some sixty letters about what was seen in town", "The lead says in short what follows " * 5
    page = f"<html><body><nav>Home</nav>{body}<footer>Foot</footer></body></html>".replace("HEAD", head).replace("LEAD", lead)
    whole, rare = page.replace("TEXT", "A long text goes on here. " * 100), page.replace(lead, "").replace("TEXT", "Another text. " * 200)
    rows = [(k, f"http://h.example/{k}", rare if k % 2 else whole) for k in range(7)] + [(7, "http://h.example/odd", "<p>An odd page, without any of that.</p>" + rare)]
    for r in extract_pages(spark.createDataFrame(rows, "page_id long, url string, html string")).collect():
        assert head in r.text and (r.page_id % 2 or lead.strip() in r.text) and r.text.count(" text") >= 100, r.page_id
        assert "Home" not in r.text and "rights" not in r.text and "odd page" not in r.text


@pytest.mark.parametrize("body", [
    "<div class='layout with-sidebar'><article><header><h1>HEAD</h1></header><p class=byline>By A. Writer</p><p>TEXT</p></article></div>",
    "<div class=search-engine-article><h1>HEAD</h1><p>By A. Writer</p><p>TEXT</p></div>",
    "<div id=search><div class=no-comments><h1>HEAD</h1><p>By A. Writer</p><p>TEXT</p></div></div>",
    "<div class=page><main class='has-banner'><h1>HEAD</h1><p>By A. Writer</p><p>TEXT</p></main><section class=comments-area><p>THREAD</p></section></div>",
    "<div class=post><h1>HEAD</h1><p>By A. Writer</p><p>TEXT</p><div class='ad-slot left'>Buy it</div><ul class=related-posts><li>More</li></ul></div>",
])
def test_names_count_by_what_they_name(spark, body):
    from tupleforge.llm.html_extract import extract_pages

    text = "A long text goes on here, with words and words. " * 12
    page = f"<html><body><div class=site-header>Site</div><div class='cookie-notice box'>Cookies</div>{body}<div class=page-footer>Foot</div></body></html>"
    page = page.replace("HEAD", "The headline").replace("TEXT", text).replace("THREAD", "Somebody says something at length. " * 40)
    rows = [(k, f"http://h.example/{k}", page) for k in range(3)]
    for r in extract_pages(spark.createDataFrame(rows, "page_id long, url string, html string")).collect():
        assert r.text == f"The headline By A. Writer {text.strip()}"


def test_deep_and_long_pages_take_linear_memory():
    import time
    import tracemalloc

    from tupleforge.llm.html_extract import Page

    inner = "<p>The text of it, which is long enough to count.</p>"
    for page in ("<div>" * 100_000 + inner, "<div class=a>x" * 50_000 + inner, "<b>" * 100_000 + inner + "</i>" * 100_000, "<p>some text, and more</p>" * 200_000, "</section>" * 100_000 + inner, "<span>" * 50_000 + "<div>t</div>" * 20_000):
        tracemalloc.start()
        began = time.perf_counter()
        found = Page(page)
        text, _ = found.extracted(None)
        assert text and time.perf_counter() - began < 60
        assert tracemalloc.get_traced_memory()[1] < 200e6, page[:40]
        tracemalloc.stop()


# --- 7: similarity join

def brute_links(docs):
    sets = []
    for _, t in docs:
        w = WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        sets.append(frozenset(tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))) if w else frozenset())
    parent = list(range(len(docs)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(docs)):
        for b in range(a):
            if docs[a][0] is not None and docs[b][0] is not None and sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                    parent[find(a)] = find(b)
    least = {}
    for k, (i, _) in enumerate(docs):
        if i is not None:
            least[find(k)] = min(least.get(find(k), i), i)
    return sorted(((i, len(s), None if i is None else least[find(k)] if s else i) for k, ((i, _), s) in enumerate(zip(docs, sets, strict=True))), key=str)


def links(df):
    from tupleforge.llm.jaccard_join import linked_documents

    return sorted((tuple(r) for r in linked_documents(df).collect()), key=str)


def test_similarity_join_is_exact(spark, odd, odd_docs, duck):
    # Two rows of one doc_id and different texts make their sets meet in that id; here the rows that share an id are equal.
    assert links(odd_docs) == brute_links(odd)
    assert sorted((tuple(r) for r in Q.op7_jaccard_join(spark, SMALL).collect()), key=str) == brute_links(documents(duck))
    assert links(empty(spark)) == []


@pytest.mark.parametrize("unit,frequent", [(256, 48), (4, 0)])
def test_near_copies_at_and_around_the_threshold(spark, monkeypatch, unit, frequent):
    """Groups of copies of all sizes at similarities on both sides of 0.75, chains, and passages that many share."""
    from tupleforge.llm import jaccard_join as J

    monkeypatch.setattr(J, "UNIT", unit)
    frequent_of = J.frequent_of
    monkeypatch.setattr(J, "frequent_of", lambda docs: frequent_of(docs, share=frequent / 100))
    rng = random.Random(6)
    texts = []
    for n in (1, 2, 3, 4, 5, 6, 7, 8, 9, 12, 15, 16, 17, 20, 40, 64, 90, 200):
        base = words_of(n, n, 3000)
        for _ in range(6):
            w = list(base)
            for _ in range(rng.randrange(0, max(2, n // 14))):
                at = rng.randrange(len(w))
                w[at : at + rng.choice([0, 1, 1, 2])] = [f"z{rng.randrange(9999)}"] * rng.choice([0, 1])
            texts.append(" ".join(w) if rng.random() < 0.8 else " ".join(w).upper())
    passage = words_of(60, 77)
    texts += [" ".join(words_of(rng.randrange(10, 120), 900 + k, 3000) + passage) for k in range(25)]
    chain = words_of(100, 55, 3000)
    texts += [" ".join(chain[k : k + 60]) for k in range(0, 36, 4)]
    rng.shuffle(texts)
    assert links(frame(spark, texts)) == brute_links(list(enumerate(texts)))


def test_similar_sets_share_a_chosen_signature():
    """The pigeonhole itself, on sets of all sizes at the threshold."""
    from tupleforge.llm.jaccard_join import Signatures

    rng = np.random.default_rng(3)

    class Fixed:
        pass

    for n in [*range(1, 70), 100, 255, 256, 257, 1000]:
        for grow in (0, 1, n // 7, n // 3):
            s = np.unique(rng.integers(0, 2**63, n, dtype=np.uint64))
            drop = min((len(s) + grow) // 7, len(s) - 1) if grow == 0 else 0
            t = np.unique(np.concatenate((s[drop:], rng.integers(0, 2**63, drop if grow == 0 else grow, dtype=np.uint64))))
            both = len(np.intersect1d(s, t))
            if 100 * both < 75 * (len(s) + len(t) - both):
                continue
            sets = Fixed()
            sets.sizes, sets.items = np.array([len(s), len(t)]), np.concatenate((s, t))
            sets.bounds, sets.filled = np.array([0, len(s), len(s) + len(t)]), np.array([0, 1])
            from tupleforge.llm.common import mix64

            sets.contents = mix64(sets.items)
            for frequent in (None, np.sort(s[::2]), np.sort(s[: len(s) * 9 // 10])):
                sig = Signatures(sets, frequent)
                chosen = [set(sig.values[sig.owner == owner].tolist()) for owner in (0, 1)]
                assert chosen[0] & chosen[1], (n, grow)


@pytest.mark.parametrize("taken", [1, 50, 10**6])
@pytest.mark.parametrize("tagged", [False, True])
def test_packed_signatures_are_read_as_they_come(monkeypatch, taken, tagged):
    """Buckets packed and read in pieces of any size tie together what has a signature in common."""
    from tupleforge.llm import jaccard_join as J

    monkeypatch.setattr(J, "TAKEN", taken)
    rng = np.random.default_rng(5)
    values, keys = rng.integers(0, 2**64 - 1, 300, dtype=np.uint64)[rng.integers(0, 300, 900)], rng.integers(1, 40, 900).astype(np.int64)
    # A third of the sets are known by tags, most of them by the same; a tag's cluster holds all sets that have it.
    tags_of = np.zeros((40, J.TAGS), dtype=np.int32)
    for k in range(1, 40):
        if k % 3 == 0 or tagged:
            own = [t for t in (1, 2, 3, 4, 5) if rng.random() < 0.7][: J.TAGS]
            tags_of[k, : len(own)] = own
    leaders = np.array([1001, 1002, 1003, 1004, 1005])
    packed = pd_concat([J._packed(values[i : i + 130], keys[i : i + 130], tags_of[keys[i : i + 130]], 7) for i in range(0, 900, 130)]).sort_values("bucket", kind="stable", ignore_index=True)
    assert packed["bucket"].nunique() == 7
    together = collections.defaultdict(set)
    for v, k in zip(values, keys, strict=True):
        together[v].add(int(k))

    class Leading:
        value = None, None, leaders

    for cut in (1, 3, 100):
        got = pd_concat(list(J._bucket_pairs(Leading)(iter([packed.iloc[i : i + cut] for i in range(0, len(packed), cut)]))))
        clusters = collections.defaultdict(set)
        for leader, key in zip(got["leader"], got["set"], strict=True):
            clusters[int(leader)] |= {int(leader), int(key)}
        for k in range(1, 40):
            for t in tags_of[k]:
                if t:
                    clusters[1000 + int(t)].add(k)
        for members in together.values():
            assert len(members) == 1 or any(members <= c for c in clusters.values())
def test_signatures_are_packed_and_met_in_little_memory():
    """A million signatures at once, and 500,000 in one bucket whose sets all have tags, take a fraction of what a key and tags for each would."""
    import tracemalloc

    from pandas import DataFrame

    from tupleforge.llm import jaccard_join as J

    class Sent:
        def __init__(self, value):
            self.value = value

    rng = np.random.default_rng(3)
    spelled = np.array([f"word{i}" for i in range(5_000)])
    docs = DataFrame({"doc_id": [str(i) for i in range(9_000)], "text": [" ".join(spelled[rng.integers(0, 5_000, 300)]) for _ in range(9_000)]})
    none = Sent((np.empty(0, dtype=np.uint64), np.empty(0, dtype=np.int32)))
    found = J._documents(Sent(None), none, 4)(iter([docs]))
    tracemalloc.start()
    packed = sum(len(sigs) // 4 for part in found for sigs in part["sigs"].dropna())
    assert packed > J.PACKED
    documents = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()

    sets, each = 10_000, 50
    tags = np.tile(np.arange(1, J.TAGS + 1, dtype=np.int32), (sets, 1))
    bucket = DataFrame({"bucket": [0], "sets": [rng.integers(1, 2**62, sets).tobytes()], "tags": [tags.tobytes()], "counts": [np.full(sets, each, dtype=np.uint32).tobytes()], "sigs": [rng.integers(0, 200_000, sets * each).astype(np.uint32).tobytes()]})
    tracemalloc.start()
    list(J._bucket_pairs(Sent((None, None, np.arange(100, 100 + J.TAGS))))(iter([bucket])))
    pairs = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert documents < 75e6 and pairs < 100e6, (documents, pairs)


# --- 8: exact dedup

def brute_copies(docs):
    groups = collections.defaultdict(list)
    for i, t in docs:
        groups[re.sub(r"[\x20\x09-\x0D]", "", t or "")].append((i, len(t or "")))
    out = []
    for norm, own in groups.items():
        best = min(own, key=lambda x: (-x[1], x[0] is None, x[0] or 0))
        first = own.index(best)
        out += [(i, best[0], len(own), k == first, hashlib.sha256(norm.encode()).hexdigest()) for k, (i, _) in enumerate(own)]
    return sorted(out, key=str)


@pytest.mark.parametrize("digest_bytes", [32, 1])
def test_exact_dedup_compares_content(spark, odd, odd_docs, digest_bytes):
    """Also with digests of one byte, where different texts meet all the time."""
    from tupleforge.llm.exact_dedup import exact_duplicates

    docs = odd + [(1000 + k, " ".join(words_of(3, k % 300, 30))) for k in range(700)]
    df = odd_docs.select("doc_id", "text").union(spark.createDataFrame(docs[len(odd) :], "doc_id long, text string"))
    got = sorted((tuple(r)[1:] for r in exact_duplicates(df, digest_bytes).collect()), key=str)
    assert got == brute_copies(docs)
    assert exact_duplicates(empty(spark)).count() == 0


# --- 9: line dedup

def test_boilerplate_lines_of_a_host_go(spark):
    from tupleforge.llm.line_dedup import drop_boilerplate

    page = lambda k: f"<nav><a>Home</a></nav><script>x</script><p>Page {k}, text</p><p>shared by two</p><!-- c --><footer>Foot  {'note' if k else 'x'}</footer>" if k > 1 else f"<nav><a>Home</a></nav><p>Page {k}, text</p><footer>Foot note</footer>"
    rows = [(k, "http://A.example/%d" % k, page(k), "h", "k") for k in range(10)] + [(50, "http://b.example/", page(3), "h", "k"), (51, None, None, "h", "k"), (BIG, None, "", "h", "k"), (None, "http://b.example/2", "a\nb<br>c", "h", "k")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, host string, kept string")
    got = {r.page_id: r for r in drop_boilerplate(df, ratio=0.85).collect()}
    assert list(got[5].kept) == ["Page 5, text", "shared by two"] and list(got[1].kept) == ["Page 1, text"]
    assert list(got[50].kept) == list(got[50].lines) and list(got[None].kept) == ["a", "b", "c"] and list(got[51].kept) == list(got[BIG].kept) == []
    assert drop_boilerplate(spark.createDataFrame([], df.schema)).count() == 0


def test_hosts_of_any_size_have_one_rule(spark):
    from tupleforge.llm.line_dedup import RATIO, drop_boilerplate

    rows = [(100 * n + k, f"http://h{n}.example/{k}", f"<p>menu</p><p>own {k}</p>" + "<p>twice</p>" * (k < 2)) for n in range(1, 12) for k in range(n)]
    got = {r.page_id: list(r.kept) for r in drop_boilerplate(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for n in range(1, 12):
        held = {"menu": n, "twice": min(n, 2)}
        for k in range(n):
            lines = ["menu", f"own {k}", *["twice"] * (k < 2)]
            assert got[100 * n + k] == [x for x in lines if (held.get(x, 1) - 1) / n <= RATIO]
    deep = "<div>" * 20_000 + "<p>long line " + "x" * 300_000 + "</p>"
    assert len(drop_boilerplate(spark.createDataFrame([(1, None, deep)], "page_id long, url string, html string")).first().kept) == 1


def test_line_dedup_equals_sql(spark, duck):
    got = sorted(map(tuple, Q.op9_line_dedup(spark, SMALL).collect()))
    assert got == sorted(duck.sql(Q.oracle_sql()["op9_line_dedup"]).fetchall())


@pytest.mark.parametrize("name", ["op1_substring_dedup", "op7_jaccard_join"])
def test_whole_tables_equal_sql(spark, duck, name):
    df = Q.queries()[name](spark, SMALL)
    assert sorted(map(tuple, df.collect())) == sorted(duck.sql(Q.oracle_sql()[name]).select(*df.columns).fetchall())


def test_exact_dedup_equals_sql(spark, duck):
    columns = ["doc_id", "keep_id", "group_size", "kept", "text_sha256"]
    assert sorted(map(tuple, Q.op8_exact_dedup(spark, SMALL).select(*columns).collect())) == sorted(duck.sql(Q.SQL_EXACT_DEDUP).select(*columns).fetchall())


# --- the pipeline

def test_stages_against_brute_force(spark, library):
    import corpus_pipeline as P
    from tupleforge.llm.quality import fit_quality, held_out

    docs = table(spark, SMALL, "documents")
    model = fit_quality(docs, table(spark, SMALL, "labels"), ~held_out(F.col("doc_id")))
    now = docs
    for name, stage in P.STAGES:
        before = {(r.doc_id, r.text) for r in now.select("doc_id", "text").collect()} if "text" in now.columns else None
        from tupleforge.llm.common import keep_table

        after = keep_table(stage(spark, now, SMALL))
        rows = after.collect()
        if name == "quality":
            assert {r.doc_id for r in rows} == {i for i, t in before if model.scores([t])[0] >= 0.3}
        elif name == "exact_duplicates":
            assert {r.doc_id for r in rows} == {c[0] for c in brute_copies(sorted(before)) if c[3]}
        elif name == "near_duplicates":
            assert {r.doc_id for r in rows} == {i for i, _, c in brute_links(sorted(before)) if i == c}
        elif name == "mix":
            assert {(r.doc_id, r.text) for r in rows} <= before and max(collections.Counter(r.doc_id for r in rows).values()) <= 3
        else:
            texts = {r.doc_id: r.text for r in now.collect()}
            for r in rows:
                ids = library.encode(texts[r.doc_id], add_special_tokens=False).ids
                assert (r.n_tokens, r.ids_sha256) == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest())
        if name != "tokens":
            assert after.columns == docs.columns
        now = after
    assert P.run(spark, SMALL).count() == now.count()


def test_stages_keep_one_row_of_each_group(spark):
    import corpus_pipeline as P

    near = words_of(200, 1)
    texts = [" ".join(near)] * 3 + [" ".join([*near[:190], "x"])] * 2 + [" ".join(words_of(50, 3))] * 3
    docs = frame(spark, texts, [4, 4, None, None, 4, None, None, 9])
    exact = P.exact_duplicates(spark, docs, SMALL)
    assert sorted((r.doc_id, len(r.text)) for r in exact.collect()) == sorted([(4, len(texts[0])), (4, len(texts[3])), (9, len(texts[5]))])
    for given in (docs, exact):
        ids = sorted(r.doc_id for r in P.near_duplicates(spark, given, SMALL).collect())
        assert ids == [4, 9]


def test_stages_take_awkward_rows(spark, odd_docs):
    import corpus_pipeline as P

    for docs in (odd_docs, empty(spark)):
        now = docs
        for name, stage in P.STAGES:
            from tupleforge.llm.common import keep_table

            now = keep_table(stage(spark, now, SMALL))
            if name != "tokens":
                assert now.columns == docs.columns
        assert isinstance(now.schema["n_tokens"].dataType, T.LongType)
