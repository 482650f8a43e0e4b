"""Brute-force versions, planted cases and edge cases of the training-data operators."""

import hashlib
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from rulespan.llm.ann import ProjectionIndex, nearest, usable
from rulespan.llm.banded import edits_within
from rulespan.llm.decontaminate import contained_items, spare_bits
from rulespan.llm.html import extract, hills, main_text
from rulespan.llm.licenses import TEMPLATES, aligned, scan_licenses
from rulespan.llm import nearcopies
from rulespan.llm.nearcopies import PER_BAND, components, near_duplicates, sketches, word_counts
from rulespan.llm.packing import Limits, Packer, encoder, pack_documents
from rulespan.llm.quality import _descent, fit, quality_scores, training_rows
from rulespan.llm.revisits import canonical_url, resolve
from rulespan.llm.substring import FingerprintIndex, _dealt, _pack, _pack_ids, _part, _representatives, _unpack_ids, dedup_table, dedup_words, packed_rows
from rulespan.llm.suffixes import repeated_passages
from rulespan.llm.wordhash import words

SCHEMA = "doc_id long, text string, bucket string, n_words string, key string"
RNG = np.random.default_rng(5)
WORDS = [f"w{i}" for i in range(3000)]


def prose(n, rng=RNG):
    return " ".join(rng.choice(WORDS, n))


@pytest.fixture(scope="module")
def texts():
    base, passage = prose(120), prose(70)
    near = base.split()
    near[30] = near[80] = "changed"
    return [(1, base), (2, base), (3, " ".join(near)), (4, None), (5, ""), (6, "two words"), (7, "two words"), (8, prose(40) + " " + passage + " " + prose(90)), (9, prose(60) + "\n" + passage), (10, prose(5000)), (11, prose(30)), (12, " \t\n ")]


@pytest.fixture(scope="module")
def docs(spark, texts):
    return spark.createDataFrame([(i, t, "clash", "clash", "clash") for i, t in texts], SCHEMA)


def brute_words(texts, width=13):
    seen, out = {}, {}
    for i, t in sorted(texts):
        w = (t or "").encode().split()
        own = [b" ".join(w[j : j + width]) for j in range(len(w) - width + 1)]
        gone = [False] * len(w)
        for j, x in enumerate(own):
            if seen.get(x, i) < i:
                gone[j : j + width] = [True] * width
        for x in own:
            seen.setdefault(x, i)
        out[i] = (len(w), sum(gone), hashlib.sha256(b" ".join(a for a, g in zip(w, gone) if not g)).hexdigest())
    return out


@pytest.mark.parametrize("shares", [(1,), (1, 3), (1, 1, 1, 1, 1, 1)])
def test_substring_against_brute_force(docs, texts, shares):
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept) for r in dedup_words(docs, shares=shares).collect()}
    assert got == brute_words(texts)


def test_substring_index_compacts(spark, texts):
    index = FingerprintIndex(spark, buckets=256, fanout=2, parts=4)
    frames = [spark.createDataFrame([x], "doc_id long, text string") for x in texts if x[0] in (1, 8, 9)]
    found = [index.fold(f).count() for f in frames]
    assert found[0] == 0 and found[2] > 0 and len(index.runs) == 1
    rows = packed_rows(spark.createDataFrame([x for x in texts if x[0] in (1, 8, 9)], "doc_id long, text string"), 4)
    repeats = [(d, p) for r in index.repeats(rows).collect() for d, p in zip(_unpack_ids(r.docs).tolist(), _unpack_ids(r.places).tolist())]
    assert sorted(repeats) == [(9, p) for p in range(60, 118)]


def _twins(n):
    """Two different words of 2**n letters whose sums over letters times powers of any odd number agree modulo 2**64."""
    flips = [bin(i).count("1") % 2 for i in range(2**n)]
    return "".join("ab"[x] for x in flips), "".join("ba"[x] for x in flips)


def test_substring_keeps_words_that_only_collide(spark):
    """Words that collide in polynomial hashes, and windows that are candidates without being equal."""
    rng = np.random.default_rng(8)
    tail, (x, y), shared = " ".join(f"w{i}" for i in range(12)), _twins(11), prose(20, rng)
    rows = [(1, f"{x} {tail}"), (2, f"{y} {tail}"), (3, prose(30, rng)), (4, shared + " " + prose(9, rng)), (5, prose(7, rng) + " " + shared), (6, shared), (6, prose(9, rng))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r.doc_id, r.n_words): r.n_removed for r in dedup_words(docs).collect()}
    assert got == {(1, 13): 0, (2, 13): 0, (3, 30): 0, (4, 29): 0, (5, 27): 20, (6, 20): 20, (6, 9): 0}
    index = FingerprintIndex(spark, buckets=64, parts=2)
    hashes, first, *_ = words(pa.array([t for _, t in rows]))
    every = _dealt(_representatives(hashes, first, 13)[0], 64)[1]
    index.candidates = [spark.createDataFrame([(_pack(every), _pack_ids(np.full(len(every), i)), int(_part(np.array([i]), 2)[0])) for i in range(1, 7)], "keys binary, docs binary, part int")]
    found = [(d, p) for r in index.repeats(packed_rows(docs, 2)).collect() for d, p in zip(_unpack_ids(r.docs).tolist(), _unpack_ids(r.places).tolist())]
    assert {d for d, _ in found} == {5, 6} and {p for d, p in found if d == 5} == set(range(7, 15)) and len(found) == 16


def test_substring_table_keeps_columns(docs):
    out = dedup_table(docs)
    assert out.columns == docs.columns
    ids = {r.doc_id for r in out.collect()}
    assert 2 not in ids and {1, 4, 5, 11, 12} <= ids
    assert out.where("doc_id = 11").first().text == docs.where("doc_id = 11").first().text


def test_near_duplicates(docs):
    got = {r.doc_id: r.class_id for r in near_duplicates(docs).collect()}
    assert got[1] == got[2] == got[3] == 1 and got[6] == got[7] == 6
    assert all(got[i] == i for i in (4, 5, 8, 9, 10, 11, 12))


def _changed(text, share, rng):
    w = np.array(text.split(), object)
    w[rng.choice(len(w), int(share * len(w)), False)] = "other"
    return " ".join(w)


def test_near_duplicates_settle_every_pair_that_meets(spark):
    """Families that share a long passage but not enough of it, with near copies of each inside,
    and copies with many scattered edits: classes are those of all pairs that meet in a band."""
    rng = np.random.default_rng(3)
    passage, rows = prose(150, rng), []
    for _ in range(12):
        own = passage + " " + prose(60, rng)
        rows += [own, _changed(own, 0.1, rng), _changed(own, 0.15, rng)]
    for _ in range(40):
        own = prose(120, rng)
        rows += [own, _changed(own, 0.1, rng)]
    rows = [(i, rows[j]) for i, j in enumerate(rng.permutation(len(rows)))]
    hashes, first, *_ = words(pa.array([t for _, t in rows]))
    drawn = sketches(hashes, first)
    bands = drawn.reshape(len(rows), -1, PER_BAND)
    parts = [hashes[first[i] : first[i + 1]] for i in range(len(rows))]
    counts = word_counts(hashes[: first[-1]], first).astype(int)
    want, low = list(range(len(rows))), 0
    for i in range(len(rows)):
        for j in range(i):
            edits = edits_within(parts[i], parts[j], max(len(parts[i]), len(parts[j])))
            over = counts[i] - counts[j]
            assert max(over[over > 0].sum(), -over[over < 0].sum()) <= edits
            if (bands[i] == bands[j]).all(axis=1).any() and edits <= 0.2 * max(len(parts[i]), len(parts[j])) + 1e-9:
                low += (drawn[i] == drawn[j]).mean() < 0.2
                a, b = want[i], want[j]
                want = [min(a, b) if x in (a, b) else x for x in want]
    assert low > 3
    got = {r.doc_id: r.class_id for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == dict(enumerate(want))


def test_near_duplicates_in_split_buckets(spark, monkeypatch):
    """Buckets of many chunks of either side give the classes of unsplit ones."""
    rng = np.random.default_rng(13)
    passage, rows = prose(150, rng), []
    for _ in range(15):
        own = passage + " " + prose(60, rng)
        rows += [own, _changed(own, 0.1, rng)]
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    whole = sorted(map(tuple, near_duplicates(docs).collect()))
    monkeypatch.setattr(nearcopies, "CHUNK", 3)
    split = sorted(map(tuple, near_duplicates(docs).collect()))
    assert [x[:2] for x in whole] == [x[:2] for x in split] and len({x[1] for x in whole}) < len(rows)


def test_near_duplicates_recall(spark):
    """Pairs that differ by words in one place, and scattered ones: share of pairs found by edits."""
    rng = np.random.default_rng(14)
    for share, scattered, least in ((0.05, True, 0.9), (0.18, False, 0.9)):
        rows = []
        for i in range(40):
            own = prose(150, rng)
            w = own.split()
            n = int(share * len(w))
            rows += [(2 * i, own), (2 * i + 1, _changed(own, share, rng) if scattered else " ".join(w[: 150 - n] + prose(n, rng).split()))]
        got = {r.doc_id: r.class_id for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
        assert np.mean([got[2 * i] == got[2 * i + 1] == 2 * i for i in range(40)]) >= least, (share, scattered)


def test_near_duplicates_edge_cases(spark):
    """Null ids and texts, one very long text and its copy, repeated rows, clashing columns."""
    rng = np.random.default_rng(15)
    long = prose(60_000, rng)
    rows = [(1, long), (2, long + " end"), (3, None), (3, None), (None, long), (4, "a b"), (4, "a b"), (5, " a\tb")]
    docs = spark.createDataFrame([(i, t, 9, 9, "x") for i, t in rows], "doc_id long, text string, class_id long, lead long, sketch string")
    got = sorted((r.doc_id, r.class_id) for r in near_duplicates(docs).collect())
    assert got == [(1, 1), (2, 1), (3, 3), (3, 3), (4, 4), (4, 4), (5, 4)]


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (7, 7)], "doc_id long, lead long")
    got = {r.node: r.class_id for r in components(edges).collect()}
    assert all(got[i] == 0 for i in range(41)) and got[101] == got[100] == 100


def test_edits():
    rng = np.random.default_rng(1)
    for _ in range(200):
        a = rng.integers(0, 9, rng.integers(0, 25)).tolist()
        b = [x for x in a if rng.random() > 0.2]
        b.insert(int(rng.integers(0, len(b) + 1)), 3)
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            new = [i]
            for j, y in enumerate(b, 1):
                new.append(min(new[-1] + 1, row[j] + 1, row[j - 1] + (x != y)))
            row = new
        for most in (0, 2, 5, 30):
            assert edits_within(np.array(a, np.uint64), np.array(b, np.uint64), most) == (row[-1] if row[-1] <= most else -1)


def test_decontamination(spark, docs, texts):
    passage = " ".join(dict(texts)[10].split()[2000:2030])
    items = spark.createDataFrame([(1, passage.upper()), (2, prose(30)), (3, "short one"), (4, None), (5, " ".join(passage.split()[:28]) + " other end")], "item_id long, text string")
    got = {(r.doc_id, r.item_id): r.containment for r in contained_items(docs, items).collect()}
    assert got == {(10, 1): 1.0, (10, 5): pytest.approx(24 / 26, abs=1e-6)}
    assert got == {(r.doc_id, r.item_id): r.containment for r in contained_items(docs, items, broadcast_rows=200).collect()}
    assert spare_bits(1) > spare_bits(30)


def test_passages(docs):
    got = {r.doc_id: (r.start_word, r.end_word, r.first_doc) for r in repeated_passages(docs.where("doc_id in (8, 9, 10)")).collect()}
    assert got == {8: (40, 110, 9), 9: (60, 130, 8)}


@pytest.mark.parametrize("chunk", [4096, 16])
def test_passages_by_brute_force(spark, chunk):
    """Passages that share pieces with different documents to the left and to the right; small
    chunks force split groups."""
    rng = np.random.default_rng(11)
    core, rows = prose(150, rng).split(), []
    for i in range(60):
        a = int(rng.integers(0, 80))
        b = int(rng.integers(a + 20, 151))
        rows.append((i, " ".join([prose(int(rng.integers(0, 30)), rng), *core[a:b], prose(int(rng.integers(0, 30)), rng), *core[: int(rng.integers(0, 70))]])))
    got = {(r.doc_id, w) for r in repeated_passages(spark.createDataFrame(rows, "doc_id long, text string"), chunk=chunk).collect() for w in range(r.start_word, r.end_word)}
    where = {}
    for i, t in rows:
        t = t.split()
        for s in range(len(t) - 49):
            where.setdefault(tuple(t[s : s + 50]), []).append((i, s))
    want = {(i, s + j) for places in where.values() if len({i for i, _ in places}) > 1 for i, s in places for j in range(50)}
    assert got == want


def test_licenses(spark):
    near = TEMPLATES["MIT"].split()
    del near[40], near[60]
    rows = [(1, "Intro\nReleased under the MIT License.\nmore"), (2, " ".join(near)), (3, "licensed cats"), (4, None), (5, ""), (6, "MIT License"), (1, "Intro\nReleased under the MIT License.\nmore"), (7, prose(4000) + " gnu lesser general public license\nVersion 3, 29 June 2007 " + prose(9)), (8, "It is licensed under the terms of the MIT license, see there"), (9, "Mozilla Public License Version 2.0\n====")]
    docs = spark.createDataFrame([(i, t, "x", 1.0) for i, t in rows], "doc_id long, text string, template string, coverage double")
    got = [(r.doc_id, r.template, round(r.coverage, 2), r.start_word) for r in scan_licenses(docs).collect()]
    assert got.count((1, "MIT-line", 1.0, 1)) == 2 and {x[0] for x in got} == {1, 2, 7, 8, 9}
    assert [x for x in got if x[0] == 2 and x[1] == "MIT"][0][2] == pytest.approx(0.98, abs=0.02)
    assert (7, "LGPL-3.0-title", 1.0, 4000) in got and (8, "MIT-line-2", 1.0, 2) in got and (9, "MPL-2.0-title", 1.0, 0) in got


def test_licenses_by_brute_force(spark):
    """Against alignments of every template with every place of every text, for texts with planted notices
    that have few changed words."""
    rng, rows = np.random.default_rng(12), []
    names = sorted(TEMPLATES)
    for i in range(12):
        own = TEMPLATES[names[int(rng.integers(len(names)))]].split()
        for _ in range(len(own) // 20):
            own[int(rng.integers(len(own)))] = "changed"
        rows.append((i, f"{prose(int(rng.integers(0, 40)), rng)} {' '.join(own)} {prose(int(rng.integers(0, 40)), rng)}"))
    got = {(r.doc_id, r.template, r.matched) for r in scan_licenses(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    folded = lambda t: words(pa.array([t], pa.large_string()), True)[0]
    for i, t in rows:
        text, all_of = folded(t), []
        for name in names:
            own = folded(TEMPLATES[name])
            band = max(2, len(own) // 5)
            best = max((aligned(own, text, s, band) for s in range(-band, len(text), band)), default=(0, 0, 0))
            if best[0] >= 0.8 * len(own):
                all_of.append((best[0], best[0] / len(own), name))
        top = max(x[:2] for x in all_of)
        assert {x[1:] for x in got if x[0] == i} == {(min(x[2] for x in all_of if x[:2] == top), top[0])}


def test_neighbours(spark):
    rng = np.random.default_rng(3)
    rows = [(i, rng.standard_normal(16).tolist(), "x", "x") for i in range(300)] + [(300, None, "x", "x"), (301, [0.0] * 16, "x", "x"), (302, [float("nan")] * 16, "x", "x"), (303, [1.0, None] * 8, "x", "x"), (304, [1.0], "x", "x"), (320, [2.0], "x", "x"), (5, rows_five := [9.0] * 16, "x", "x")]
    rows[7] = (7, rows[40][1], "x", "x")
    base = usable(spark.createDataFrame(rows, "vec_id long, embedding array<float>, v string, rank string"))
    got = nearest(base, base.where("vec_id % 20 = 0").withColumnRenamed("vec_id", "query_id"), block=64, query_block=8).collect()
    v = {i: np.array(x, np.float32).astype(float) for i, x, *_ in rows[:300]}
    v[5] = min(v[5], np.array(rows_five), key=lambda x: x.tolist())
    found = 0
    for q in range(0, 300, 20):
        own = sorted((r for r in got if r.query_id == q), key=lambda r: r.rank)
        want = sorted((-float(v[q] @ v[i]), i) for i in v if i != q)[:20]
        assert [r.rank for r in own] == list(range(1, 21))
        assert all(abs(r.score - v[q] @ v[r.vec_id]) < 1e-12 for r in own)
        found += len({r.vec_id for r in own} & {i for _, i in want})
    assert found >= 0.9 * 300
    assert [(r.vec_id, r.score) for r in got if r.query_id == 320] == [(304, 2.0)]


def test_neighbours_ties(spark):
    """Of many equal vectors the smallest ids are returned, in any blocks."""
    rng = np.random.default_rng(6)
    one, two = rng.standard_normal(24).tolist(), rng.standard_normal(24).tolist()
    rows = [(i, one if i % 7 else two) for i in range(1003)]
    base = usable(spark.createDataFrame(rows, "vec_id long, embedding array<double>"))
    got = nearest(base, base.where("vec_id in (20, 840)").withColumnRenamed("vec_id", "query_id"), block=1).collect()
    for q, same in ((20, [i for i in range(1003) if i % 7 and i != 20]), (840, [i for i in range(0, 1003, 7) if i != 840])):
        own = sorted((r for r in got if r.query_id == q), key=lambda r: r.rank)
        assert [r.vec_id for r in own] == same[:20] and len({r.score for r in own}) == 1


def test_neighbours_work_follows_the_data():
    """Clustered vectors: the windows stay narrow and few vectors are verified."""
    rng = np.random.default_rng(9)
    centres = rng.standard_normal((200, 32))
    vectors = (centres[:, None] + 0.05 * rng.standard_normal((200, 40, 32))).reshape(-1, 32)
    index = ProjectionIndex(vectors, float(np.sqrt((vectors**2).sum(axis=1)).max()), 48)
    picked = vectors[::400]
    hits = sum(len(np.intersect1d(np.argsort(-(vectors @ v))[:21], found)) for v, found in zip(picked, index.search(picked, 21, 0.72, 1.2, 1.2)))
    checked = index.n_verified
    assert hits >= 0.9 * 21 * 20 and checked < 0.25 * 20 * len(vectors)


def test_packing(spark, docs, texts):
    rows = pack_documents(docs).collect()
    encode, _ = encoder("byte_bpe_50k")
    ids = {i: np.array([*encode(t or ""), 1], np.uint32) for i, t in texts}
    for i, own in ids.items():
        pieces = sorted((r for r in rows if r.doc_id == i), key=lambda r: r.start)
        assert [p.start for p in pieces] == np.cumsum([0, *(p.length for p in pieces)])[:-1].tolist()
        assert sum(p.length for p in pieces) == len(own) == pieces[0].doc_tokens
        assert all(zlib.crc32(own[p.start : p.start + p.length].astype("<u4").tobytes()) == p.ids_crc32 for p in pieces)
    fill = {}
    for r in sorted(rows, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == fill.get(r.sequence_id, 0)
        fill[r.sequence_id] = r.offset + r.length
    assert max(fill.values()) <= 2048


def test_packing_limits():
    rng, p = np.random.default_rng(0), Packer(Limits(512, 4, 100), waiting=32)
    total = 0
    for d in range(300):
        n = int(rng.integers(1, 900))
        total += n
        p.add(d, np.arange(n, dtype=np.uint32), rng.random(n) < 0.4)
    p.finish()
    bins = {}
    for r in p.rows:
        bins.setdefault(r[5], []).append(r)
    assert sum(r[2] for r in p.rows) == total
    assert all(sum(r[2] for r in b) <= 512 and len(b) <= 4 and sum(r[7] for r in b) <= 100 for b in bins.values())


def test_tokenizer_ids_match():
    from rulespan import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(str(_tokenizer_assets.path("byte_bpe_50k.json")))
    encode, _ = encoder("byte_bpe_50k")
    for x in ("", "Hello  world\n\n don't", "äöü été 日本語 🙂", "a" * 500, "<|endoftext|>", "a <|endoftext|> b<|endoftext|><|endoftext", "123 456,789!!"):
        assert encode(x) == t.encode(x, add_special_tokens=False).ids


def _bins(rows):
    out = {}
    for r in sorted(rows, key=lambda r: (r.sequence_id, r.offset)):
        out.setdefault(r.sequence_id, []).append(r)
    return out


def test_packing_closes_bins_by_each_limit(spark):
    """Bins that end because tokens, segments or loss-bearing ids are used up; prompts bear no loss."""
    text = "word " * 3000
    tokens = _bins(pack_documents(spark.createDataFrame([(1, text)], "doc_id long, text string"), Limits(64, 8, 64)).collect())
    assert any(sum(r.length for r in b) == 64 and len(b) < 8 for b in tokens.values())
    short = spark.createDataFrame([(i, "a b") for i in range(40)], "doc_id long, text string").coalesce(1)
    segments = _bins(pack_documents(short, Limits(64, 8, 64)).collect())
    assert any(len(b) == 8 and sum(r.length for r in b) < 64 for b in segments.values())
    loss = _bins(pack_documents(spark.createDataFrame([(1, text)], "doc_id long, text string"), Limits(64, 8, 40)).collect())
    assert all(sum(r.n_loss for r in b) <= 40 for b in loss.values()) and any(sum(r.n_loss for r in b) == 40 for b in loss.values())
    turns = spark.createDataFrame([(1, "a question of four words", "an answer", "x"), (2, None, "b", "x"), (3, "c", None, "x")], "doc_id long, prompt string, text string, length string")
    got = {r.doc_id: r for r in pack_documents(turns, Limits(64, 8, 64), prompt="prompt").collect()}
    assert (got[1].n_loss, got[1].doc_tokens) == (3, 8) and got[2].n_loss == 2 and got[3].n_loss == 1


def test_html():
    page = '<html><head><title>T</title><script>if (a<b) x("</p>")</script></head><body><header>Site</header><nav><a href=x>Home</a></nav><article><h1>A &amp; B</h1><p>One   two<br>three<p>Four <b>five</b> &lt;six&gt;<div class="ad">Buy now</div><ul><li>item</ul></article><aside>Side</aside><div id="comments"><p>Nice!</p></div><footer>&copy; x</footer></body></html>'
    assert main_text(page) == "A & B\nOne two three\nFour five <six>\nitem"
    assert main_text(None) == main_text("") == ""
    body = "<p>" + "long paragraph of text " * 10 + "</p>"
    assert main_text(f"<body><div class=menu><p>Menu</p></div>{body}<form><p>Sign up</p></form><p class=cookie>Cookies") == ("long paragraph of text " * 10).strip()
    assert main_text("<article><p>cut of") == "cut of"


def test_html_points_decide(spark):
    """Surges and dives decide inside and outside an article; names are hints; places are exact."""
    long, other = "long paragraph of text " * 10, "words of another kind " * 8
    p, q = f"<p>{long}</p>", f"<p>{other}</p>"
    long, other = long.strip(), other.strip()
    assert main_text(f"<nav><a>x</a></nav><div>{p}</div><aside><article>teaser</article></aside>") == long
    assert main_text(f"<article><p>A card.</p></article><div>{p}</div>") == long
    assert main_text(f"{p}<div class='product-side'>{q}</div>{p}") == f"{long}\n{other}\n{long}"
    assert main_text(f"{p}<div class='comments'><p>Nice, thank you!</p><p>Me too.</p></div>{p}") == f"{long}\n{long}"
    assert main_text("\u0130" * 6 + f" x<script>'</p>'</script>{p}<SCRIPT>1</Script>{q}") == "\u0130" * 6 + f" x\n{long}\n{other}"
    assert main_text(f"<ul><li><a href=x>{long}</a></li></ul><p><br></p><hr>{q}") == other
    assert main_text("<p>only a short line") == "only a short line"
    rng = np.random.default_rng(4)
    for _ in range(200):
        weights = [float(x) for x in rng.choice([0, 0, 5, 30, 90], int(rng.integers(0, 25)))]
        back = [bool(x) for x in rng.random(len(weights)) < 0.5]
        total = lambda i: sum(w for k, w in enumerate(weights) if i <= k < i + 3)  # noqa: B023, E731
        want, free = [], 0
        for i in range(len(weights)):
            if i >= free and weights[i] and total(i) >= 60:
                free = next((k for k in range(i, len(weights)) if total(k) == 0), len(weights))
                low = i
                while back[i] and low > max((b for _, b, _ in want), default=0) and total(low - 1) > 0:
                    low -= 1
                want.append((low, free, sum(weights[low:free])))
        assert hills(weights, back, 60) == want
    rows = [(1, "u", None, "c"), (1, "u", None, "c"), (2, None, "", "c"), (3, "u", p * 300, "c")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = sorted(tuple(r) for r in extract(pages).collect())
    assert [x[3] for x in got] == [0, 0, 0, 300 * len(long) + 299] and got[3][2] == "\n".join([long] * 300)
    assert extract(pages.limit(0)).count() == 0


def test_revisits(spark):
    rows = [
        (1, "http://A.com/x/#f", 10, 200, "e1", None, None, {"content-type": "text/html", "date": "10"}, 5),
        (2, "https://a.com/x", 20, 304, "e1", None, None, {"date": "20", "content-length": "0"}, None),
        (3, "a.com:80/x?utm_a=1", 30, 304, "e2", None, None, None, None),
        (4, "https://b.com", 5, 304, None, None, None, None, None),
        (5, None, 50, 304, None, None, None, None, None),
        (6, "a.com/x", 40, 304, None, None, None, {"etag": "n"}, None),
    ]
    df = spark.createDataFrame(rows, "record_id long, url string, ts long, status int, etag string, last_modified string, digest string, headers map<string,string>, n_payload long")
    got = {r.record_id: r for r in resolve(df).collect()}
    assert [got[i].state for i in range(1, 7)] == ["full", "resolved", "mismatch", "unmatched", "unmatched", "resolved"]
    assert got[2].headers == {"content-type": "text/html", "date": "20"} and got[2].n_payload == 5 and got[6].headers["etag"] == "n"
    assert resolve(df.limit(0)).count() == 0
    assert spark.createDataFrame([("HTTP://u@WWW.A.com:80/p/?b=2&a=1&ref=z#q",)], "u string").select(canonical_url(F.col("u"))).first()[0] == "a.com/p?a=1&b=2"
    ports = [("http://a.com:443",), ("https://a.com:443",), ("https://a.com:80",), ("a.com:80",)]
    assert [r[0] for r in spark.createDataFrame(ports, "u string").select(canonical_url(F.col("u"))).collect()] == ["a.com:443", "a.com", "a.com:80", "a.com"]


def test_revisit_validators(spark):
    """Last-Modified and digest decide where no ETag is carried; clashing columns are ignored."""
    full = (1, "http://a.com", 1, 200, "e", "mon", "d", None, 3)
    rows = [full, *((i, "http://a.com", i, 304, None, m, g, None, None) for i, (m, g) in enumerate([("mon", None), ("tue", "d"), (None, "d"), (None, "x"), (None, None)], 2))]
    df = spark.createDataFrame([(*r, "x", 5) for r in rows], "record_id long, url string, ts long, status int, etag string, last_modified string, digest string, headers map<string,string>, n_payload long, state string, slice long")
    got = {r.record_id: (r.state, r.n_payload) for r in resolve(df).collect()}
    assert got == {1: ("full", 3), 2: ("resolved", 3), 3: ("mismatch", None), 4: ("resolved", 3), 5: ("mismatch", None), 6: ("resolved", 3)}


def test_quality(spark):
    rng = np.random.default_rng(2)
    rows = [(i, (prose(60, rng) if i % 3 else prose(60, rng).replace(" ", "!! ").upper())) for i in range(400)]
    docs = spark.createDataFrame([*rows, (1000, None), (1001, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(bool(i % 3)), 0) for i in range(400)] + [(3, None, 0)], "doc_id long, quality int, toxic int")
    model = fit(*training_rows(docs, labels))
    got = {r.doc_id: r for r in quality_scores(docs, model).collect()}
    assert len(got) == 402 and all(0 <= r.score <= 1 for r in got.values())
    held = [i for i in range(400) if zlib.crc32(str(i).encode()) % 5 == 0]
    assert np.mean([got[i].predicted == int(bool(i % 3)) for i in held]) > 0.95
    assert fit(["a"], [1]).scores(pa.array(["b", None])).tolist() == pytest.approx([2 / 3] * 2)


def test_quality_solver_by_brute_force():
    """The descent ends where projected gradient steps on the whole dual end."""
    rng = np.random.default_rng(21)
    rows = [np.unique(rng.integers(0, 40, 12)) for _ in range(60)]
    y = np.where([(r < 15).mean() + 0.1 * rng.standard_normal() > 0.35 for r in rows], 1, -1)
    ratio = rng.standard_normal(40)
    x = np.zeros((60, 41))
    for i, r in enumerate(rows):
        x[i, r], x[i, 40] = ratio[r] / np.sqrt(len(r)), 1
    upper = np.where(y > 0, 1.0, max(1.0, (y > 0).sum() / max(1, (y < 0).sum())) ** 0.5)
    gram = (x * y[:, None]) @ (x * y[:, None]).T
    alpha = np.zeros(60)
    for _ in range(20_000):
        alpha = np.clip(alpha - (gram @ alpha - 1) / np.linalg.norm(gram, 2), 0, upper)
    best = (alpha * y) @ x
    w, bias = _descent(rows, y, ratio, 1.0, 3000)
    scaled = np.append(w / ratio, bias)
    assert np.allclose(scaled, best, atol=2e-3)


def test_quality_edge_cases(spark):
    """Null and repeated ids, null and very long texts, clashing columns, empty tables, bytes bound."""
    rng = np.random.default_rng(22)
    rows = [(i, prose(20, rng) if i % 2 else prose(20, rng).upper()) for i in range(100)] + [(None, "x"), (7, "twice"), (200, None), (201, prose(40_000, rng))]
    docs = spark.createDataFrame([(i, t, 0.5, 1) for i, t in rows], "doc_id long, text string, score double, quality int")
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(100)] + [(None, 1, 0)], "doc_id long, quality int, toxic int")
    texts, marks = training_rows(docs, labels)
    assert len(texts) == sum(zlib.crc32(str(i).encode()) % 5 != 0 for i in range(100)) and "x" not in texts
    assert 0 < len(training_rows(docs, labels, most_bytes=1000)[0]) < len(texts)
    model = fit(texts, marks)
    got = quality_scores(docs, model).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 for r in got)
    assert quality_scores(docs.limit(0), model).count() == 0
    assert fit(*training_rows(docs.limit(0), labels)).scores(pa.array(["b"])).tolist() == pytest.approx([0.5])


def test_empty_tables(spark, docs):
    none = docs.limit(0)
    items = spark.createDataFrame([], "item_id long, text string")
    assert near_duplicates(none).count() == 0
    assert dedup_words(none).count() == 0
    assert repeated_passages(none).count() == 0
    assert scan_licenses(none).count() == 0
    assert pack_documents(none).count() == 0
    assert contained_items(docs, items).count() == 0
    base = usable(spark.createDataFrame([], "vec_id long, embedding array<float>"))
    assert nearest(base, base.withColumnRenamed("vec_id", "query_id")).count() == 0


def brute_pipeline(rows, items):
    """{doc_id: words kept} after near copies, repeated passages and leaks, all pairs compared."""
    class_of = {i: i for i, _ in rows}
    words_of = {i: (t or "").split() for i, t in rows}
    for i in sorted(words_of):
        for j in sorted(words_of):
            a, b = words_of[i], words_of[j]
            if i < j and a and b and abs(len(a) - len(b)) <= 0.2 * max(len(a), len(b)):
                code = {w: k for k, w in enumerate(dict.fromkeys(a + b))}
                x, y = (np.array([code[w] for w in t], np.uint64) for t in (a, b))
                if edits_within(x, y, int(0.2 * max(len(a), len(b)) + 1e-9)) >= 0:
                    old, new = class_of[j], class_of[i]
                    class_of = {d: new if c == old else c for d, c in class_of.items()}
    left = {i: words_of[i] for i in words_of if class_of[i] == i}
    seen, cut = set(), {}
    for i in sorted(left):
        w = left[i]
        own = [tuple(w[k : k + 13]) for k in range(len(w) - 12)]
        gone = [False] * len(w)
        for k, x in enumerate(own):
            if x in seen:
                gone[k : k + 13] = [True] * 13
        seen.update(own)
        if not any(gone) or not all(gone):
            cut[i] = [x for x, g in zip(w, gone) if not g]
    grams = lambda t: {tuple(t[k : k + 5]) for k in range(len(t) - 4)}
    wanted = [grams(t.lower().split()) for _, t in items]
    return {i: w for i, w in cut.items() if not any(len(g & grams([x.lower() for x in w])) >= 0.8 * len(g) for g in wanted)}


def test_pipeline_by_brute_force(spark, tmp_path):
    """Planted exact and near copies, passages and leaks; null texts and ids, repeated rows."""
    import corpus_pipeline

    rng = np.random.default_rng(30)
    passage, item = prose(60, rng), prose(30, rng)
    rows = [(i, prose(int(rng.integers(60, 120)), rng)) for i in range(30)]
    rows += [(30, rows[3][1]), (31, " ".join(rows[4][1].split()[:-2])), (32, prose(80, rng) + " " + passage), (33, passage + " " + prose(90, rng)), (34, prose(70, rng) + " " + item + " " + prose(50, rng)), (35, passage), (36, None), (37, ""), (38, "short one")]
    extra = [(5, rows[5][1]), (None, "no id at all"), (None, rows[6][1])]
    docs = [(i, t, "en", "s", len(t or "")) for i, t in rows + extra]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i in range(20)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    want = brute_pipeline(rows, [(1, item)])
    assert not {30, 31, 34, 35} & set(want) and len(want[33]) == 90
    encode, _ = encoder("byte_bpe_50k")
    text_of = dict(rows)
    sizes = sorted([(i, len(encode((text_of[i] or "") if len(w) == len((text_of[i] or "").split()) else " ".join(w))) + 1) for i, w in want.items()] + [(-1, len(encode(t)) + 1) for i, t in extra if i is None])
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.doc_tokens) for r in got if r.start == 0) == sizes
    assert sum(r.length for r in got) == sum(n for _, n in sizes)
    empty = str(tmp_path) + "/none"
    for t in ("documents", "labels", "benchmark"):
        spark.read.parquet(f"{tmp_path}/{t}.parquet").limit(0).write.parquet(f"{empty}/{t}.parquet")
    assert corpus_pipeline.run(spark, empty).count() == 0


def test_pipeline(spark):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert len(corpus_pipeline.STAGES) == 5 and out.count() > 0
