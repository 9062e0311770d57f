"""Each operator against brute force, round trips or held-out labels, and on nulls, empty texts, ties and empty tables."""

import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from procnet.llm import ann, bpe, media, minhash, mixing, pii, quality, substring_dedup, suffix_dedup, toxicity
from procnet.llm.components import components
from procnet.llm.queries import tokenizer_path

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, keys string"


def prose(r, n):
    return " ".join(r.choice(["the", "of", "stone", "river", "cloud", "harbour", "walk", "silver", "éclair", "über", "x1"]) + r.choice(["", "s", "ed", ".", ","]) for _ in range(n))


@pytest.fixture(scope="module")
def docs(spark):
    """Copies, near copies, shared passages, nulls in every column, empty and long texts, repeated rows, a clashing column."""
    r = random.Random(9)
    base, passage = [prose(r, r.randint(20, 200)) for _ in range(25)], prose(r, 90)
    rows = [(i, t, "en", f"s{i % 3}", len(t), "k") for i, t in enumerate(base)]
    rows += [(30 + i, base[i], "en", "s0", 1, None) for i in range(5)]
    rows += [(40 + i, base[6].replace("stone", "rock", 1) + f" tail{i}", "de", None, 1, None) for i in range(4)]
    rows += [(50 + i, prose(r, 30) + " " + passage + " " + prose(r, 30), "en", "s1", 1, None) for i in range(4)]
    rows += [(60, "", "en", "s1", 0, None), (61, None, None, None, None, None), (None, base[0], "en", "s2", 1, None), (None, None, None, None, None, None), (62, "one two", "en", "s2", 1, None)]
    rows += [(63, "word " * 4000, "en", "s2", 1, None), (64, base[3], "en", "s1", 1, None), (64, base[3], "en", "s1", 1, None), (65, "  \n ", "en", "s1", 1, None)]
    return spark.createDataFrame(rows, SCHEMA).checkpoint()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def pairs(df):
    return [(r.doc_id, r.text or "") for r in df.collect()]


def fill(sizes, weights):
    total, out, open_ = sum(sizes), dict.fromkeys(range(len(sizes)), 0.0), set(range(len(sizes)))
    left = total
    while open_:
        w = sum(weights[i] for i in open_)
        stuck = [i for i in open_ if left * weights[i] / w > 3 * sizes[i]]
        if not stuck:
            for i in open_:
                out[i] = left * weights[i] / w
            break
        for i in stuck:
            out[i] = 3.0 * sizes[i]
            open_.remove(i)
        left = total - sum(out[i] for i in range(len(sizes)) if i not in open_)
    return out


def test_mixing(docs, none):
    got = mixing.mix(docs).toPandas()
    assert len(got) == docs.count() and mixing.mix(none).count() == 0 and mixing.take(none).count() == 0
    sizes = Counter()
    for r in docs.collect():
        sizes[r.source] += len(re.findall(r"[^\x20\x09-\x0D]+", r.text or ""))
    names = sorted((s for s in sizes if s is not None)) + [None]
    want = fill([sizes[s] for s in names], [(5, 2, 1)[i % 3] for i in range(len(names))])
    for i, s in enumerate(names):
        mine = got[got.source.isna()] if s is None else got[got.source == s]
        assert abs(mine.target.iloc[0] - want[i]) < 1e-6 and mine.source_size.iloc[0] == sizes[s]
        assert abs(mine.taken.sum() - want[i]) <= 2 + 0.02 * want[i] or want[i] < 60
    assert (got.taken <= 3 * got["size"]).all()
    again = mixing.mix(docs).toPandas()
    key = ["doc_id", "source", "size", "taken"]
    assert got[key].sort_values(key).reset_index(drop=True).equals(again[key].sort_values(key).reset_index(drop=True))
    taken = mixing.take(docs)
    assert taken.columns == docs.columns and taken.count() == got["copies"].sum()


PATTERNS = [r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]"]


def plain_spans(t):
    out = []
    for k, p in enumerate(PATTERNS):
        for m in re.finditer(p, t):
            d = re.sub("[^0-9]", "", m[0])
            if (True, k == 1 and all(int(x) <= 255 for x in m[0].split(".")), 14 <= len(d) <= 19 and pii.luhn(d), 10 <= len(d) <= 15)[k]:
                out.append((m.start(), k, m.end()))
    return sorted(out)


def test_pii_base_spans():
    r = random.Random(2)
    bits = ["a", ".", "@", "-", "+", "1", "22", "256", "é", "(", ")", " ", "\n", "4111 1111 1111 1111", "1.2.3.4", "a@b.c", "+1 555 555 5555", "٣"]
    for _ in range(5000):
        t = "".join(r.choice(bits) for _ in range(r.randint(0, 14)))
        assert pii.base_spans(t) == plain_spans(t), t


def test_pii_field_adds_and_leaves_clean(spark, docs, none):
    texts = ["mail john.smith at example dot com now", "call (415) 555-2671 today", "host 10[.]0[.]3[.]7 is up", "card 4111.1111.1111.1111 ok", "on 2024-01-12 at 10:30 we met", "he was at home", "v1.2.3 and 12.5.", "", "write to a.b@c.de, +1 (988) 555-2485"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r for r in pii.find(df).collect()}
    assert [got[i].spans for i in range(8)] == ["email:5:34", "phone:5:19", "ip:5:19", "card:5:24", "", "", "", ""]
    assert got[8].spans == "email:9:17,phone:19:36" and (got[8].n_email, got[8].n_phone) == (1, 1)
    assert got[8].base_sha256 == hashlib.sha256(got[8].spans.encode()).hexdigest()
    masked = {r.doc_id: r.text for r in pii.redact(df).collect()}
    assert masked[8] == "write to <EMAIL>, <PHONE>" and masked[4] == texts[4]
    assert pii.find(docs).where("spans <> ''").count() == 0 and pii.find(none).count() == 0
    same = pii.redact(docs)
    assert same.columns == docs.columns and same.exceptAll(docs).count() == 0


def test_pii_spelled_out_emails_without_digits():
    field = pii.train(pii.labelled())
    want = ["foo.bar [at] baz [dot] com", "JOHN AT SITE DOT COM", "JOHN.SMITH AT EXAMPLE DOT COM", "joe at mail.site dot com", "", ""]
    texts = [f"write to {w} now" for w in want[:4]] + ["he was at home", "meet me at the dot on the map"]
    got = [[(k, t[a:b]) for a, k, b in spans] for t, (_, spans) in zip(texts, pii.all_spans(texts, field), strict=True)]
    assert got == [[(0, w)] if w else [] for w in want]


def test_previous_factors():
    r = random.Random(3)
    for _ in range(60):
        s = bytes(r.choice(b"ab") for _ in range(r.randint(0, 30)))
        got, source = suffix_dedup.previous_factors(np.frombuffer(s, np.uint8))
        for i in range(len(s)):
            best = max((next((k for k in range(len(s)) if i + k >= len(s) or s[j + k] != s[i + k]), 0) for j in range(i)), default=0)
            assert best == got[i]
            assert best == 0 or s[source[i] : source[i] + best] == s[i : i + best]


def repeated(texts, n, first):
    seen = Counter()
    for t in texts:
        seen.update(t[p : p + n] for p in range(len(t) - n + 1))
    had, out = set(), []
    for t in texts:
        gone = np.zeros(len(t), bool)
        for p in range(len(t) - n + 1):
            w = t[p : p + n]
            if (w in had) if first else seen[w] > 1:
                gone[p : p + n] = True
            had.add(w)
        out.append(gone)
    return out


@pytest.mark.parametrize("hot", [2000, 1])
def test_suffix_dedup(docs, none, hot):
    rows = [t.encode() for _, t in pairs(docs)]
    want = []
    for t, gone, seen in zip(rows, repeated(rows, 60, False), repeated(rows, 40, False), strict=True):
        left = np.frombuffer(t, np.uint8)[~gone].tobytes()
        want.append((len(t), int(gone.sum()), len(suffix_dedup.T.runs(gone)), hashlib.sha256(left).hexdigest(), int(seen.sum())))
    got = suffix_dedup.dedup(docs, length=60, notice=40, gram=16, hot=hot).collect()
    assert sorted((r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256, r.n_repeated) for r in got) == sorted(want)
    assert suffix_dedup.dedup(none).count() == 0


@pytest.mark.parametrize("hot", [2000, 1])
def test_suffix_dedup_of_planted_passages(spark, hot):
    """Passages of 300, 400, 401 and 500 bytes at several offsets, one across the border of a slab, zeros among the bytes."""
    r = random.Random(21)
    letters = lambda n: "".join(r.choice("abcdefghij\0") for _ in range(n))
    passages = [letters(n) for n in (300, 400, 401, 500)]
    texts = [letters(r.randint(0, 700)) + p + letters(r.randint(0, 500)) for p in passages for _ in range(3)]
    texts += [passages[3], passages[1] + passages[2], letters(suffix_dedup.SLAB - 200) + passages[3] + letters(300), letters(380), passages[0][20:280], "\0" * 700]
    rows = [t.encode() for t in texts]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {g.doc_id: (g.n_removed, g.n_repeated, g.n_spans) for g in suffix_dedup.dedup(df, hot=hot).collect()}
    for i, (gone, seen) in enumerate(zip(repeated(rows, 400, False), repeated(rows, 256, False), strict=True)):
        assert got[i] == (int(gone.sum()), int(seen.sum()), len(suffix_dedup.T.runs(gone))), i


def test_hot_strings_return_as_ranges(spark, monkeypatch):
    """A passage in many documents of a hot bucket leaves no operator as one row for each of its positions."""
    r = random.Random(4)
    letters = lambda n: "".join(r.choice("abcdefgh") for _ in range(n))
    passage = letters(600)
    texts = [letters(50) + passage + letters(50) for _ in range(30)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    made, match = [], suffix_dedup.match_hot
    monkeypatch.setattr(suffix_dedup, "match_hot", lambda *args: made.append(match(*args)) or made[0])
    got = {x.doc_id: x.n_removed for x in suffix_dedup.dedup(df, hot=1).collect()}
    assert got == {i: int(gone.sum()) for i, gone in enumerate(repeated([t.encode() for t in texts], 400, False))}
    assert 0 < made[0].count() <= 30 * 20


def test_suffix_dedup_keeps_the_first(docs):
    own = docs.where("doc_id is not null").dropDuplicates(["doc_id"]).checkpoint()
    rows = sorted(pairs(own))
    want = {i: int(g.sum()) for (i, _), g in zip(rows, repeated([t.encode() for _, t in rows], 60, True), strict=True)}
    got = {r.doc_id: r.n_removed for r in suffix_dedup.dedup(own, length=60, notice=40, gram=16, keep="first").collect()}
    assert got == want


def test_substring_dedup(docs, none):
    rows = [(i, t.encode().split()) for i, t in pairs(docs)]
    seen = {}
    for i, w in rows:
        for p in range(len(w) - 12):
            if i is not None:
                k = tuple(w[p : p + 13])
                seen[k] = min(i, seen.get(k, i))
    want = []
    for i, w in rows:
        gone = [False] * len(w)
        for p in range(len(w) - 12):
            if i is not None and seen[tuple(w[p : p + 13])] < i:
                gone[p : p + 13] = [True] * 13
        want.append((i or -1, len(w), sum(gone), hashlib.sha256(b" ".join(x for x, g in zip(w, gone, strict=True) if not g)).hexdigest()))
    got = [(r.doc_id or -1, r.n_words, r.n_removed, r.kept_sha256) for r in substring_dedup.dedup(docs).collect()]
    assert sorted(got) == sorted(want) and substring_dedup.dedup(none).count() == 0


def test_nearest(spark):
    r = np.random.default_rng(1)
    x = r.normal(size=(400, 8)) * r.uniform(0.5, 2, (400, 1))
    x[50:90] = x[50]
    rows = [(i, [float(v) for v in x[i]]) for i in range(400)]
    rows += [(1000, None), (1020, [0.0] * 8), (1040, [float("nan")] * 8), (1060, [1.0]), (None, [1.0] * 8), (60, rows[60][1]), (1080, [])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {}
    for row in ann.search(df, lambda c: c % 20 == 0, k=10).orderBy("query_id", "rank").collect():
        got.setdefault(row.query_id, []).append((row.vec_id, row.score))
    hit = 0
    for q in range(0, 400, 20):
        s = ann.scores(np.repeat(x[q : q + 1], 400, 0), x)
        want = [(int(i), s[i]) for i in np.lexsort((np.arange(400), -s)) if i != q][:10]
        hit += len({i for i, _ in want} & {i for i, _ in got[q]})
        assert all(v == s[i] for i, v in got[q]) and got[q] == sorted(got[q], key=lambda p: (-p[1], p[0]))
    assert hit >= 0.9 * 200 and set(got) == set(range(0, 400, 20))
    assert ann.search(df.limit(0), lambda c: c % 20 == 0).count() == 0


@pytest.mark.parametrize("kind", ["clusters", "norms"])
def test_nearest_prunes_lists(spark, kind):
    """Many lists: the fitted ratio leaves most of them out on clustered vectors, and recall stays above 0.9."""
    r = np.random.default_rng(4)
    centres = r.normal(size=(60, 16))
    x = centres[r.integers(60, size=4000)] + 0.25 * r.normal(size=(4000, 16))
    if kind == "norms":
        x *= r.lognormal(0, 0.3, (4000, 1))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {}
    for row in ann.search(df, lambda c: c % 50 == 0, k=10, per_list=40).collect():
        got.setdefault(row.query_id, set()).add(row.vec_id)
    hit = 0
    for q in range(0, 4000, 50):
        s = x @ x[q]
        s[q] = -np.inf
        hit += len(set(np.argsort(-s)[:10].tolist()) & got[q])
    assert hit >= 0.9 * 800
    top = np.linalg.norm(x, axis=1).max()
    _, share = ann.fitted_ratio(ann.Graph(ann.halves(ann.raised(x, top), 64)), x, top, 10, 2, 1.1, 0.97)
    assert share < 0.5


def test_toxicity(spark, docs, none):
    r = random.Random(5)
    rows = [(i, prose(r, 60) + (f" you {r.choice(['loweish', 'loweiton', 'gruntfool'])}{r.choice('abc')} here" if i % 4 == 0 else ""), int(i % 4 == 0)) for i in range(400)]
    df = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    got = toxicity.toxicity(df.drop("toxic"), df.select("doc_id", "toxic")).join(df, "doc_id").where("held_out").collect()
    assert sum(g.predicted == g.toxic for g in got) >= 0.95 * len(got) > 0
    labels = docs.select("doc_id", F.lit(0).alias("toxic"))
    out = toxicity.toxicity(docs, labels)
    assert out.count() == docs.count() and out.where("score < 0 or score > 1 or predicted = 1").count() == 0
    assert toxicity.toxicity(none, labels.limit(0)).count() == 0


def test_toxicity_learns_from_whole_texts(spark):
    """The toxic word of each labelled long text stands behind its first 32768 bytes."""
    r = random.Random(13)
    rows = [(i, prose(r, 7000) + (" gruntfool" if i % 2 == 0 else ""), int(i % 2 == 0)) for i in range(40)] + [(100, "the gruntfool of stone", 1), (101, "the river of stone", 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    places, weights = toxicity.fit(df.drop("toxic"), df.select("doc_id", "toxic").where("doc_id < 100"))
    got = {g.doc_id: g.score for g in toxicity.score(df.where("doc_id >= 100"), places, weights).collect()}
    assert got[100] > got[101]


def test_bpe_is_exact(spark, docs, none):
    from tokenizers import Tokenizer

    library, r = Tokenizer.from_file(tokenizer_path()), random.Random(6)
    alphabet = " \t\n\r\x0b\x1c\x1f\x85\xa0 　​'aabcdeEst0199²éß中文😀.,!-<|>_ "
    texts = ["".join(r.choice(alphabet) for _ in range(r.randint(0, 30))) for _ in range(1500)] + ["<|endoftext|> it's  <|endoftext|>", "   a", "a   ", " \n x", "b" * 5000, "ᲊ𖿵x"]
    c = bpe.Codec(open(tokenizer_path(), encoding="utf-8").read())
    for t in texts:
        ids = library.encode(t, add_special_tokens=False).ids
        assert np.frombuffer(c.encode(t), "<u4").tolist() == ids and c.decode(c.encode(t)) == library.decode(ids, skip_special_tokens=False)
    got = {(g.doc_id, g.n_tokens, g.decoded_sha256) for g in bpe.encode(docs, tokenizer_path()).collect()}
    assert got == {(i, len(library.encode(t, add_special_tokens=False).ids), hashlib.sha256(t.encode()).hexdigest()) for i, t in pairs(docs)}
    assert bpe.encode(none, tokenizer_path()).count() == 0


def test_bpe_encodes_short_words_together(monkeypatch):
    """Words that no cache has seen don't go through the interpreter one at a time, and a batch of odd texts stays exact."""
    from tokenizers import Tokenizer

    library, r, single = Tokenizer.from_file(tokenizer_path()), random.Random(8), []
    c = bpe.Codec(open(tokenizer_path(), encoding="utf-8").read())
    one_piece = c.encoded
    monkeypatch.setattr(c, "encoded", lambda text: single.append(text) or one_piece(text))
    rare = ["".join(r.choice("thaeronin") for _ in range(r.randint(5, 14))) + r.choice(["", ".", ",", "\u00fc", "'s"]) for _ in range(5000)]
    text = " ".join(rare)
    assert np.frombuffer(c.encode(text), "<u4").tolist() == library.encode(text, add_special_tokens=False).ids and len(single) < 50
    alphabet = ["a", "It's", "42", "x1", "...", "  ", " ", "\n", " \n", "\t", "\x85", "\u2003", "\u00a0", "\u00e9t\u00e9", "\u4e2d\u6587", "\U0001f600", "\u1c8a", "<|endoftext|>", "y" * 70, "\x1f", "\x00", "'", "'ll"]
    texts = ["", " ", "a ", " a", *("".join(r.choice(alphabet) + r.choice(["", " "]) for _ in range(r.randint(0, 12))) for _ in range(3000))]
    assert [np.frombuffer(x, "<u4").tolist() for x in c.encode_all(texts)] == [library.encode(t, add_special_tokens=False).ids for t in texts]
    assert c.encode_all([]) == []


def test_quality(spark, docs, none):
    r = random.Random(7)
    rows = [(i, prose(r, 80) if i % 3 else "".join(r.choice("#$%& qx|") for _ in range(300)), int(i % 3 > 0)) for i in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, text string, quality int")
    kept = quality.resample(df.drop("quality"), df.select("doc_id", "quality").where("doc_id < 150")).select("doc_id").collect()
    assert len(kept) == 200 and sum(k.doc_id % 3 > 0 for k in kept) >= 195
    assert quality.resample(docs, docs.select("doc_id", F.lit(1).alias("quality")).limit(0), share=0.5).count() == round(docs.count() * 0.5)
    assert quality.resample(none, none.select("doc_id", F.lit(1).alias("quality"))).count() == 0


def test_quality_weights(spark, docs):
    """Log weights of all documents against plain counts; rows without an id don't share their noise."""
    labels = docs.where("doc_id < 10").select("doc_id", F.lit(1).alias("quality"))
    got = quality.resample(docs, labels, share=1.0).collect()
    texts = [(r.doc_id, (r.text or "").encode()) for r in docs.collect()]
    grams = [quality.features(np.frombuffer(t, np.uint8), np.array([0, len(t)]))[1].tolist() for _, t in texts]
    raw, target = Counter(range(1 << quality.BITS)), Counter(range(1 << quality.BITS))
    for (i, _), g in zip(texts, grams, strict=True):
        raw.update(g)
        if i is not None and i < 10:
            target.update(g)
    n, m = sum(raw.values()), sum(target.values())
    want = sorted((i if i is not None else -1, round(50 * sum(np.log(target[x] / m) - np.log(raw[x] / n) for x in g) / max(1, len(g)), 6)) for (i, _), g in zip(texts, grams, strict=True))
    assert np.allclose(sorted((r.doc_id if r.doc_id is not None else -1, r.log_weight) for r in got), want, atol=2e-6)
    same = spark.createDataFrame([(None, "equal words")] * 40, "doc_id long, text string")
    assert len({r.key for r in quality.resample(same, labels, share=1.0).collect()}) == 40 and quality.resample(same, labels, share=0.5).count() == 20


def test_media():
    r = np.random.default_rng(8)
    image = r.integers(0, 256, (13, 10), np.uint8)
    for raw in (media.encode_pgm(image), media.encode_bmp(image), b"P2 # c\n10 13 255\n" + " ".join(map(str, image.ravel())).encode()):
        assert (media.decode(raw)[0] == image).all()
    assert media.decode(b"P1\n2 2\n1 0\n01")[0].tolist() == [[0, 255], [255, 0]] and media.decode(b"P4\n9 1\n\x80\x80")[0].tolist() == [[0] + [255] * 7 + [0]]
    assert media.decode(b"P6 1 1 255\n\x01\x02\x03")[0].tolist() == [[[1, 2, 3]]] and media.decode(b"P5 1 1 65535\n\x01\x02")[0].tolist() == [[258]]
    assert [media.decode(b)[1] != "" for b in (b"", b"GIF", b"P5 9 9 255\n", b"BM", b"P5 x", b"P9 1 1")] == [True] * 6
    exact = image[:12, :10].reshape(6, 2, 5, 2).mean((1, 3))
    assert np.allclose(media.shrink(media.integral(image[:12]), 6, 5), exact) and abs(media.shrink(media.integral(image), 4, 3).mean() - image.mean()) < 1e-9
    parts = media.tiles(image, 8)
    assert len(parts) == 4 and (np.load(__import__("io").BytesIO(parts[0][2])) == image[:8, :8]).all()


def test_media_texts(docs, none):
    for form in ("pgm", "bmp"):
        got = media.store_texts(docs, form, with_media=True).collect()
        for r, (i, t) in zip(sorted(got, key=lambda r: (r.doc_id or -1, r.n_bytes)), sorted(pairs(docs), key=lambda x: (x[0] or -1, len(x[1].encode()))), strict=True):
            raw = t.encode() + bytes(-len(t.encode()) % 64 or (0 if t else 64))
            assert (r.doc_id, r.n_bytes, r.payload_bytes, r.payload_sha256) == (i, len(t.encode()), len(raw), hashlib.sha256(raw).hexdigest())
            assert r.tail_crc32 == __import__("zlib").crc32(raw[-64:]) and r.media_sha256 == hashlib.sha256(r.media).hexdigest() and r.media_bytes == len(r.media)
            whole = np.block([[np.load(__import__("io").BytesIO(r.tiles[2 * i + j])) for j in (0, 1)] for i in (0, 1)])
            pixels = np.frombuffer(raw, np.uint8).reshape(-1, 64)
            assert (r.n_tiles, r.tiles_sha256) == (4, hashlib.sha256(b"".join(r.tiles)).hexdigest()) and (whole == np.rint(media.shrink(media.integral(pixels), 32, 32))).all()
    assert media.store_texts(none).count() == 0
    some = docs.sparkSession.createDataFrame([("a", media.encode_pgm(np.zeros((4, 4), np.uint8))), ("b", None), ("c", b"junk")], "k string, img binary")
    shown = {r.key: r for r in media.decode_media(some, "img", "k").collect()}
    assert {k: r.error for k, r in shown.items()} == {"a": None, "b": "empty", "c": "format unknown"}
    assert (shown["a"].height, shown["a"].width, shown["a"].dhash, len(shown["a"].tiles)) == (4, 4, "0" * 16, 4) and not np.load(__import__("io").BytesIO(shown["a"].tiles[3].npy)).any()


def test_near_duplicates(docs, none):
    def grams(t):
        w = t.split()
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()

    rows = docs.where("doc_id is not null").dropDuplicates(["doc_id"]).checkpoint()
    texts = dict(pairs(rows))
    root = {i: i for i in texts}

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, a in texts.items():
        for j, b in texts.items():
            x, y = grams(a), grams(b)
            if i < j and (a == b or x and y and len(x & y) / len(x | y) >= 0.8):
                p, q = sorted((top(i), top(j)))
                root[q] = p
    got = {r.doc_id: r.class_id for r in minhash.classes(rows).collect()}
    assert got == {i: top(i) for i in texts}
    kept = minhash.keep_one(rows)
    assert sorted(r.doc_id for r in kept.collect()) == sorted({top(i) for i in texts}) and kept.columns == docs.columns
    assert minhash.classes(docs).count() == docs.count() and minhash.classes(none).count() == 0 and minhash.keep_one(none).count() == 0


def test_near_duplicates_of_a_hot_group(spark):
    """Copies with a fifth of own words, of a text that 30 of 66 rows hold, and a passage repeated 10 and 50 times."""
    r = random.Random(12)
    say = lambda n, k: " ".join(f"{k}{r.randrange(10**6)}" for _ in range(n))
    base, passage = say(200, "w"), say(40, "p")
    rows = [(i, base) for i in range(20)] + [(20 + i, f"{base} {say(48, 'x')}") for i in range(10)]
    rows += [(100 + i, say(60, "o")) for i in range(34)] + [(200, f"{passage} " * 10), (201, f"{passage} " * 50)]
    got = {g.doc_id: g.class_id for g in minhash.classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: 0 if i < 30 else 200 if i >= 200 else i for i, _ in rows}


def test_components(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (7, 7), (101, 100)], "a long, b long")
    assert {(r.root, r["count"]) for r in components(e).groupBy("root").count().collect()} == {(0, 41), (100, 2)}
    assert components(e.limit(0)).count() == 0
