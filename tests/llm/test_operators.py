"""Training-data operators against plain Python on small tables, with nulls, empties, ties and repeated rows."""

from __future__ import annotations

import collections
import hashlib
import math
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from ctxrank.llm import bpe, exact_dedup, langid, lm_score, ngram_join, packing, pii, quality, url_filter, vector_search
from ctxrank.llm.components import components
from ctxrank.llm.queries import held_out
from ctxrank.llm.wordtable import WordTable, default_vocabulary

LOW = {i: i + 32 for i in range(65, 91)}
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, ids string"
WORDS = [f"w{i}" for i in range(120)]


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOW))


@pytest.fixture(scope="module")
def texts():
    base = " ".join(WORDS)
    near = " ".join(["x", *WORDS[1:]])
    out = [base, base, base.upper(), near, None, "", "   ", "one two", "One  two", "it's <|endoftext|> ok", "日本語 é ü", "a@b.co, +1 (487) 555-7209, 4111 1111 1111 1111; 10.0.0.1", "y" * 30_000, " ".join(WORDS[:60]), " ".join(WORDS[60:])]
    return [(i, t) for i, t in enumerate(out)] + [(0, base), (None, base)]


@pytest.fixture(scope="module")
def docs(spark, texts):
    return spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t), "clash") for i, t in texts], SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_components_by_contraction(spark):
    chain = [(i, i + 1) for i in range(40)] + [(100, 90), (90, 95), (7, 7), (None, 3)]
    got = {r.node: r.component for r in components(spark.createDataFrame(chain, "a long, b long")).collect()}
    assert {got[i] for i in range(41)} == {0} and got[100] == got[90] == got[95] == 90
    assert not components(spark.createDataFrame([], "a long, b long")).collect()


def test_components_of_long_chains_and_wide_bands(spark):
    rising = [(i, i + 1) for i in range(500)]
    band = [(1000 + i, 1000 + i + step) for i in range(400) for step in range(1, 6)]
    zigzag = [(2000 + i, 2000 + (i * 7 + 3) % 300) for i in range(300)]
    edges = rising + band + zigzag
    parent = {n: n for e in edges for n in e}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        x, y = sorted((find(a), find(b)))
        parent[y] = x
    got = components(spark.createDataFrame(edges, "a long, b long")).collect()
    assert sorted((r.node, r.component) for r in got) == sorted((n, find(n)) for n in parent)


def test_ngram_join(spark, docs, texts, empty):
    sets = {}
    for i, t in texts:
        w = words(t)
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    parent = {i: i for i in sets if i is not None}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in parent:
        for b in parent:
            inter, union = len(sets[a] & sets[b]), len(sets[a] | sets[b])
            if a < b and union and 100 * inter >= 80 * union and find(a) != find(b):
                x, y = sorted((find(a), find(b)))
                parent[y] = x
    got = ngram_join.link_components(docs).collect()
    assert len(got) == len(texts)
    for r in got:
        assert r.n_shingles == len(sets[r.doc_id])
        if r.doc_id is not None:
            assert r.component_id == find(r.doc_id)
    assert not ngram_join.link_components(empty).collect()
    kept = [r.doc_id for r in ngram_join.keep_one(docs).collect() if r.doc_id is not None]
    assert set(kept) == {find(i) for i in parent}


def test_tree_join_loses_no_pair():
    rng = np.random.default_rng(1)
    points = rng.integers(0, 6, (150, ngram_join.GROUPS))
    points[75:] = np.maximum(points[:75] + rng.integers(-1, 2, (75, ngram_join.GROUPS)), 0)
    sizes = points.sum(axis=1)
    a, b = ngram_join.tree_join(ngram_join.Tree(points, sizes), ngram_join.Tree(points, sizes))
    got = set(zip(a.tolist(), b.tolist(), strict=True))
    for i in range(150):
        for j in range(150):
            possible = 180 * np.minimum(points[i], points[j]).sum() >= 80 * (sizes[i] + sizes[j])
            assert not (possible and 100 * min(sizes[i], sizes[j]) >= 80 * max(sizes[i], sizes[j])) or (i, j) in got


def test_group_counts_of_a_very_large_set_are_whole(monkeypatch):
    shingles = np.sort(np.arange(70_000, dtype=np.uint64) + (np.uint64(5) << np.uint64(58)))
    monkeypatch.setattr(ngram_join, "shingle_batch", lambda column: [shingles])
    monkeypatch.setattr(ngram_join, "raw_texts", lambda docs: type("Local", (), {"mapInArrow": lambda self, run, schema: run})())
    run = ngram_join.prefixes(None, np.empty(0, np.uint64))
    batch = pa.RecordBatch.from_arrays([pa.array([1]), pa.array([b"x"])], ["id", "raw"])
    row = next(run(iter([batch]))).to_pylist()[0]
    point = np.frombuffer(row["point"], dtype=ngram_join.COUNT).reshape(ngram_join.GROUPS, -1).sum(axis=1)
    assert row["n"] == 70_000 and point.tolist() == [70_000 * (g == 5) for g in range(ngram_join.GROUPS)]
    assert ngram_join.folded([row["point"], np.zeros(ngram_join.GROUPS, ngram_join.COUNT).tobytes()])[0].tolist() == point.tolist()


def test_exact_dedup(docs, texts, empty):
    groups = collections.defaultdict(list)
    for i, t in texts:
        groups[(t or "").translate(LOW)].append(i)
    got = exact_dedup.exact_dedup(docs).collect()
    assert len(got) == len(texts)
    by_key = collections.Counter()
    for r in got:
        text = next(t for t in groups if hashlib.sha256(t.encode()).hexdigest() == r.text_sha256)
        ids = groups[text]
        assert r.group_size == len(ids) and r.keep_id == max(i for i in ids if i is not None)
        by_key[text] += r.kept
    assert set(by_key.values()) == {1}
    assert not exact_dedup.exact_dedup(empty).collect()
    assert exact_dedup.keep_distinct(docs).count() == len(groups)


def test_heavy_groups_take_the_broadcast_path(spark):
    many = spark.range(3000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "hot").otherwise(F.concat(F.lit("t"), F.col("id"))).alias("text"))
    table = exact_dedup.digests(many)
    assert exact_dedup.heavy_winners(table).count() == 1
    assert exact_dedup.decide(table).where("kept").count() == 2001


def test_personal_data(docs, texts, empty):
    got = {r.doc_id: r for r in pii.pii_report(docs).collect()}
    assert (got[11].n_email, got[11].n_ip, got[11].n_card, got[11].n_phone) == (1, 1, 1, 1)
    assert got[11].spans == "email:0:6,ip:48:56,card:27:46,phone:8:25"
    assert got[4].spans == got[5].spans == "" and not pii.pii_report(empty).collect()
    assert {r.text for r in pii.redact(docs).where("doc_id = 11").collect()} == {"<EMAIL>, <PHONE>, <CARD>; <IP>"}


@pytest.mark.parametrize("text,spans", [("a@b.c_d@e.f", "email:0:5,email:5:11"), ("a@b.c..d@e.f.", "email:0:5,email:5:12"), ("1.2.3.4.5.6.7.8 300.1.1.1", "ip:0:7,ip:8:15"), ("😀 a@b.co", "email:2:8"), ("GB82 WEST 1234 5698 7654 32", "iban:0:27"), ("ssn 123-45-6789", "ssn:4:15"), ("123-45-6789", "")])
def test_spans(spark, text, spans):
    assert pii.pii_report(spark.createDataFrame([(1, text)], "doc_id long, text string")).first().spans == spans


def test_tokens_equal_the_library_and_survive_small_tables(docs, texts, monkeypatch):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(default_vocabulary())
    tok.no_truncation()
    want = [tok.encode(t or "", add_special_tokens=False).ids for _, t in texts]
    monkeypatch.setattr("ctxrank.llm.wordtable.TABLE_WORDS", 50)
    table = WordTable(default_vocabulary())
    for _ in range(2):
        assert [x.tolist() for x in table.encode_batch([None if t is None else t.encode() for _, t in texts])] == want
    got = sorted((r.doc_id is None, r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in bpe.digest_round_trip(docs).collect())
    assert got == sorted((i is None, i, len(x), hashlib.sha256(" ".join(map(str, x)).encode()).hexdigest(), hashlib.sha256(tok.decode(x, skip_special_tokens=False).encode()).hexdigest()) for (i, _), x in zip(texts, want, strict=True))
    pairs = {r.doc_id: r.text for r in bpe.decode(bpe.encode(docs.where("doc_id = 7"))).collect()}
    assert pairs[7] == tok.decode(want[7], skip_special_tokens=False)


def test_word_table_is_bounded_and_leaves_the_worker_with_its_operator():
    import tracemalloc

    from ctxrank.llm import words, wordtable

    table = wordtable.table_for(default_vocabulary())
    tracemalloc.start()
    for k in range(20):
        table.encode_batch([" ".join(f"x{i}" for i in range(k * 40_000, (k + 1) * 40_000)).encode()])
    held = tracemalloc.get_traced_memory()[0]
    tracemalloc.stop()
    assert held < 100e6
    batch = pa.RecordBatch.from_arrays([pa.array([b"one two"])], ["raw"])
    assert [p.num_rows for p in words.slices(iter([batch]), keep=default_vocabulary())] == [1]
    assert wordtable.table_for(default_vocabulary()) is table
    assert [p.num_rows for p in words.slices(iter([batch]))] == [1]
    assert wordtable.table_for(default_vocabulary()) is not table


def test_packing(docs, texts, empty):
    got = packing.pack(docs.where("doc_id > 0")).collect()
    table = WordTable(default_vocabulary())
    ids = {i: np.append(x, 2) for (i, _), x in zip(texts, table.encode_batch([None if t is None else t.encode() for _, t in texts]), strict=True) if i}
    by_doc, by_seq = collections.defaultdict(list), collections.defaultdict(list)
    for r in got:
        by_doc[r.doc_id].append(r)
        by_seq[r.sequence_id].append(r)
    for i, x in ids.items():
        at = 0
        for r in sorted(by_doc[i], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(x) and r.ids_crc32 == zlib.crc32(x[at : at + r.length].astype("<u4").tobytes())
            at += r.length
        assert at == len(x)
    for rows in by_seq.values():
        at = 0
        for r in sorted(rows, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 4096 and (at == 4096 or at & (at - 1) == 0)
    assert not packing.pack(empty).collect()


def test_differencing_is_near_equal_and_whole():
    sizes = [int(x) for x in np.random.default_rng(2).integers(1, 1500, 200)]
    parts = packing.differencing(sizes, 24)
    loads = [sum(sizes[i] for i in p) for p in parts]
    assert sorted(i for p in parts for i in p) == list(range(200)) and max(loads) - min(loads) < 100
    assert all(sum(sizes[i] for i in p) <= 4096 for p in packing.pack_whole(sizes, 4096))


def test_vector_search_with_duplicates_and_unusable_rows(spark):
    rng = np.random.default_rng(4)
    rows = [(i, [float(x) for x in rng.normal(size=8)]) for i in range(300)] + [(i, [0.5] * 8) for i in range(300, 360)]
    rows += [(400, None), (420, [None] * 8), (440, [float("nan")] * 8), (None, [0.1] * 8), (300, [0.5] * 8)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    usable = {i: np.floor(np.array(v, dtype=np.float32).astype(float) * 64) for i, v in rows if i is not None and v and all(x is not None and math.isfinite(x) for x in v)}
    want = set()
    for q in usable:
        if q % 20 == 0:
            best = sorted(((-int(usable[q] @ v), i) for i, v in usable.items() if i != q))[:20]
            want |= {(q, r + 1, i, -s) for r, (s, i) in enumerate(best)}
    got = {(r.query_id, r.rank, r.vec_id, r.score) for r in vector_search.top_k(df, F.col("vec_id") % 20 == 0).collect()}
    assert got == want
    assert not vector_search.top_k(df.limit(0), F.col("vec_id") % 20 == 0).collect()


def test_base_score_and_held_out_gain(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    got = {r.doc_id: r for r in lm_score.score(docs, held_out(7)).collect()}
    tokens = {r.doc_id: [*words(r.text), None] for r in docs.select("doc_id", "text").collect()}
    c = collections.Counter()
    for i, t in tokens.items():
        if zlib.crc32(str(i).encode()) % 7 != 2:
            c.update(t)
    n, v = sum(c.values()), len(c)
    for i, t in tokens.items():
        assert got[i].n_tokens == len(t) and got[i].n_known == sum(c[w] > 0 for w in t) and got[i].train_tokens == n
        assert got[i].base_score == pytest.approx(sum(math.log10((c[w] + 1) / (n + v + 1)) for w in t), rel=1e-9)
    held = [r for r in got.values() if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)


def test_lm_score_splits_every_text_once(spark, monkeypatch, tmp_path):
    log = str(tmp_path / "split")

    class Counted(lm_score.Words):
        def __init__(self, column, lower=False):
            super().__init__(column, lower)
            with open(log, "a") as f:
                f.write(f"{len(column)}\n")

    monkeypatch.setattr(lm_score, "Words", Counted)
    monkeypatch.setattr(lm_score, "BLOCK_BYTES", 300)
    monkeypatch.setattr(lm_score, "WORD_BYTES", 200)
    rows = [(i, [" A b\t", "", None, " \n ", "é b c d"][i % 5]) for i in range(300)]
    got = lm_score.score(spark.createDataFrame(rows, "doc_id long, text string"), held_out(7)).collect()
    assert sorted(r.doc_id for r in got) == list(range(300))
    assert all(r.n_tokens == len(words(t)) + 1 for r in got for t in [rows[r.doc_id][1]])
    with open(log) as f:
        assert sum(map(int, f)) == 300


@pytest.mark.parametrize(("width", "rows"), [(4, 1000), (31, 1000), (33, 5), (4, 0)])
def test_pairs_are_ranked_like_unique(width, rows):
    rng = np.random.default_rng(3)
    high, low = (rng.integers(0, min(1 << width, 1 << 31), rows) for _ in range(2))
    high[rows // 2 :], low[rows // 2 :] = high[: rows - rows // 2], low[: rows - rows // 2]
    row, at = lm_score.ranked(high, low, width)
    pairs = sorted(set(zip(high.tolist(), low.tolist(), strict=True)))
    assert list(zip(high[row].tolist(), low[row].tolist(), strict=True)) == pairs
    assert [pairs[i] for i in at] == list(zip(high.tolist(), low.tolist(), strict=True))


@pytest.mark.parametrize(("hot", "parity"), [(1_000_000, False), (40, False), (1_000_000, True), (40, True)])
def test_lm_score_keeps_every_context_that_is_frequent_and_diverges(spark, monkeypatch, hot, parity):
    rng = np.random.default_rng(5)
    successor = rng.integers(0, 9000, (9000, 2))
    rows = []
    for i in range(700):
        w = [int(rng.zipf(1.2)) % 9000]
        for _ in range(int(rng.integers(0, 130))):
            w.append(int(successor[w[-1], rng.integers(0, 2)]) if rng.random() < 0.6 else int(rng.zipf(1.2)) % 9000)
        rows.append((i, " ".join(f"w{x}" for x in w)))
    if parity:  # one symbol tells nothing of the next, two do: states that stay only as suffixes
        bits = [rng.integers(0, 2, 60) for _ in range(700)]
        for b in bits:
            b[2::3] = b[::3] ^ b[1::3]
        rows = [(i, " ".join("xy"[k] for k in b)) for i, b in enumerate(bits)]
    rows += [(700, None), (701, ""), (None, rows[3][1]), (5, rows[5][1])]
    monkeypatch.setattr(lm_score, "BLOCK_BYTES", 60_000)
    monkeypatch.setattr(lm_score, "BUCKET_KEYS", 9_000)
    monkeypatch.setattr(lm_score, "HOT", hot)
    got = collections.defaultdict(list)
    for r in lm_score.score(spark.createDataFrame(rows, "doc_id long, text string"), held_out(7)).collect():
        got[r.doc_id].append(r.score)
    seqs = [(i, [*words(t), None]) for i, t in rows]
    training = [t for i, t in seqs if i is None or zlib.crc32(str(i).encode()) % 7 != 2]
    c = collections.Counter(w for t in training for w in t)
    total = sum(c.values()) + len(c) + 1
    following = collections.defaultdict(collections.Counter)
    for t in training:
        for j, w in enumerate(t):
            following[(t[j - 1] if j else None,)][w] += 1
            if j:
                following[(t[j - 2] if j > 1 else None, t[j - 1])][w] += 1
    candidates = {k: f for k, f in following.items() if sum(f.values()) >= 8}
    assert parity or sum(c.values()) > 8 * 2048 and len(c) > 4096 and sum(len(k) == 2 for k in candidates) > 100

    def prob(context, w, states):
        if not context:
            return (c[w] + 1) / total
        low = prob(context[1:], w, states)
        if context not in states:
            return low
        f = states[context]
        return (f[w] + len(f) * low) / (sum(f.values()) + len(f))

    kept = {k for k, f in candidates.items() if sum((p := prob(k, w, candidates)) * math.log(p / prob(k[1:], w, candidates)) for w in f) >= 0.02}
    suffixes = {k[1:] for k in kept if len(k) == 2}
    assert not parity or suffixes - kept
    kept |= suffixes
    states = {k: candidates[k] for k in kept}
    assert len(got) == 703 and len(got[5]) == 2
    for i, t in seqs:
        want = sum(math.log10(prob(((t[j - 2] if j > 1 else None), t[j - 1]) if j else (None,), w, states)) for j, w in enumerate(t))
        assert got[i] == pytest.approx([want] * len(got[i]), rel=1e-9)


def test_language(spark, small, docs, empty):
    table = spark.read.parquet(f"{small}/documents.parquet")
    got = langid.identify(table, held_out(4)).join(table.select("doc_id", "lang"), "doc_id").where("held_out and lang_pred <> 'und'").collect()
    assert sum(r.lang == r.lang_pred for r in got) >= 0.95 * len(got)
    edge = {r.doc_id: r for r in langid.identify(docs, held_out(4)).collect()}
    assert edge[4].lang_pred == edge[6].lang_pred == "und" and edge[0].lang_pred == "en" and 0 <= edge[0].score <= 1
    assert not langid.identify(empty, held_out(4)).collect()


def test_quality(spark, small, empty):
    table, labels = (spark.read.parquet(f"{small}/{n}.parquet") for n in ("documents", "labels"))
    got = quality.classify(table, labels).join(labels, "doc_id").collect()
    good, poor = ([r.kept for r in got if r.quality == q] for q in (1, 0))
    assert sum(good) >= 0.97 * len(good) and sum(poor) <= 0.3 * len(poor)
    assert not quality.classify(empty, labels).collect()
    assert quality.classify(table, labels.limit(0)).where("kept").count() == table.count()


def test_kth_largest(spark):
    df = spark.range(50_000).select((F.hash("id") % 1000 / 7.0).alias("x"))
    values = sorted((r.x for r in df.collect()), reverse=True)
    for k in (1, 777, 49_999):
        assert quality.kth_largest(df, "x", k) == pytest.approx(values[k - 1])


def test_url_filter(spark):
    link = '<link rel="canonical" href="{}">'
    rows = [(1, "http://a.com/en/1", link.format("http://z.org/x")), (2, "https://z.org/x#top", None), (3, "http://q.net/de/1", link.format("//z.org/y")), (4, "http://z.org/y", ""), (5, "http://Example.com/en/7", None), (6, None, None), (7, "no scheme", "<p>"), (8, "http://z.org/other", '<meta http-equiv="refresh" content="0; url=http://b.com/en/2">'), (9, "http://www.example.net/de/8", None)]
    got = {r.page_id: (r.host, r.rule, r.verdict) for r in url_filter.judge(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1] == ("a.com", "com/en/", "block") and got[2][1:] == (None, "block")
    assert got[3][1:] == ("net/de/", "allow") and got[4][1:] == (None, "allow")
    assert got[5][1:] == ("example.com/en/7", "allow") and got[9][1:] == ("example.net/de/8", "block")
    assert got[6] == ("", None, "allow") and got[7] == ("", None, "allow") and got[8][1:] == (None, "block")


def test_ngram_join_of_a_document_with_several_texts(spark):
    a, b = WORDS[:60], WORDS[60:]
    rows = [(1, " ".join(a)), (5, " ".join(["x", *a[1:]])), (5, " ".join(["y", *b[1:]])), (9, " ".join(b)), (3, "alone here")]
    got = {(r.doc_id, r.n_shingles, r.component_id) for r in ngram_join.link_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {(1, 56, 1), (5, 56, 1), (9, 56, 1), (3, 1, 3)}


def test_ngram_join_of_a_family_without_a_common_leader(spark):
    """Documents that drift step by step: each links to the next ones only, and all of them are one component."""
    rng = np.random.default_rng(3)
    text, rows = [f"v{x}" for x in rng.integers(0, 10**9, 200)], []
    for i in range(60):
        rows.append((i, " ".join(text)))
        for at in rng.integers(0, 200, 2):
            text[at] = f"z{i}-{at}"
    long = " ".join(f"q{x}" for x in rng.integers(0, 10**9, 30_000))
    rows += [(1000, long), (1001, long + " end"), (1002, " ".join(f"p{x}" for x in rng.integers(0, 10**9, 30_000)))]
    sets = {i: {tuple(w[k : k + 5]) for k in range(len(w) - 4)} for i, t in rows if (w := t.split())}
    label = {i: i for i in sets}
    for a in sorted(sets):
        for b in sorted(sets):
            if a < b and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]) and label[a] != label[b]:
                low, high = sorted((label[a], label[b]))
                label = {i: low if x == high else x for i, x in label.items()}
    got = {r.doc_id: r.component_id for r in ngram_join.link_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == label


def test_vector_search_beyond_doubles(spark):
    rows = [(0, [1e7, 1.0, 0.0]), (1, [1e7, 0.0, 1.0]), (2, [1e7, 2.0, 0.0]), (20, [0.0, 1.0, 1.0]), (21, [-1e7, 0.0, 3.0]), (22, [1.0])]
    got = collections.defaultdict(list)
    for r in vector_search.top_k(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), F.col("vec_id") % 20 == 0, 2).collect():
        got[r.query_id].append((r["rank"], r.vec_id, r.score))
    ints = {i: [math.floor(64 * x) for x in v] for i, v in rows if len(v) == 3}
    for q in (0, 20):
        want = sorted((-sum(x * y for x, y in zip(ints[q], v, strict=True)), i) for i, v in ints.items() if i != q)[:2]
        assert sorted(got[q]) == [(n + 1, i, -s) for n, (s, i) in enumerate(want)]


def test_personal_data_equals_plain_patterns(spark, small):
    base = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}

    def luhn(d):
        return sum(int(x) if i % 2 == 0 else sum(divmod(2 * int(x), 10)) for i, x in enumerate(reversed(d))) % 10 == 0

    def good(kind, m):
        d = re.sub("[^0-9]", "", m)
        return {"email": True, "ip": kind == "ip" and all(int(p) <= 255 for p in m.split(".")), "card": 13 <= len(d) <= 19 and luhn(d), "phone": 9 <= len(d) <= 15}[kind]

    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()]
    rows += [(10**6, "a@b.c.d. x@y 1.2.3.4.5 256.1.1.1 +1 (222) 333-4444) 4111-1111 1111 1111 5"), (10**6 + 1, None), (10**6 + 2, "a@b.co" * 20_000), (10**6 + 2, "")]
    docs = spark.createDataFrame([(i, t, "clash") for i, t in rows], "doc_id long, text string, email string")
    got = sorted((r.doc_id, r.n_email, r.n_ip, r.n_card, r.n_phone, r.base_sha256, len(r.spans.split(",")) == len(r.scores.split(","))) for r in pii.pii_report(docs).collect())
    want = []
    for i, t in rows:
        found = {k: [m.span() for m in re.finditer(p, t or "") if good(k, m.group())] for k, p in base.items()}
        joined = ",".join(f"{k}:{a}:{b}" for k in base for a, b in found[k])
        want.append((i, *(len(found[k]) for k in base), hashlib.sha256(joined.encode()).hexdigest(), True))
    assert got == sorted(want)


def test_quality_weights_equal_plain_counts(spark):
    from xxhash import xxh3_64_intdigest as h64

    rows = [(1, "Good words go here"), (2, "good Words, go go"), (3, "BUY 100 now!! now!!"), (4, None), (5, ""), (5, "go go"), (6, "x" * 50_000 + " y")]
    docs = spark.createDataFrame([(i, t, 1.0) for i, t in rows], "doc_id long, text string, log_weight double")
    sample = spark.createDataFrame([(1, 1), (2, 1), (3, 0)], "doc_id long, quality int")
    mask, (m1, m2, m3, m4) = (1 << 64) - 1, (int(x) for x in (quality.M1, quality.M2, quality.M3, quality.M4))

    def mix(x):
        x = ((x ^ (x >> 33)) * m4) & mask
        return x ^ (x >> 29)

    def buckets(text):
        w = (text or "").encode().split()
        hs = [h64(x.lower()) for x in w]
        ss = [mix((h64(quality.shape_of(x)) * m1 + (i > 0 and w[i - 1] == x)) & mask) for i, x in enumerate(w)]
        out = [mix((a * m1) & mask) for a in hs] + [mix((a * m2 + b * m3) & mask) for a, b in zip(hs, hs[1:])]
        return [x % quality.BUCKETS for x in out + [mix((a * m1 + b * m2 + c * m3 + 1) & mask) for a, b, c in zip(ss, ss[1:], ss[2:])]]

    raw, target = np.ones(quality.BUCKETS), np.ones(quality.BUCKETS)
    for i, t in rows:
        for b in buckets(t):
            raw[b] += 1
            target[b] += i in (1, 2)
    ratio = quality.fit(docs, sample)
    seen = sorted({b for _, t in rows for b in buckets(t)})
    want = np.log(target / target.sum()) - np.log(raw / raw.sum())
    assert np.allclose(ratio[seen], want[seen])
    got = sorted((r.doc_id, r.n_features, round(r.log_weight, 6)) for r in quality.weigh(docs, ratio).collect())
    assert got == sorted((i, len(buckets(t)), round(float(sum(ratio[b] for b in buckets(t))), 6)) for i, t in rows)


def test_language_models_interpolate_and_sum_to_one(spark):
    model = langid.Model({"a": dict(langid.count_ngrams(["abab abba baab", "ab"])), "b": dict(langid.count_ngrams(["bcbc cbcb bc"]))})
    for lang in range(2):
        prob, back, floor = langid.Model._interpolate(dict(langid.count_ngrams([["abab abba baab", "ab"], ["bcbc cbcb bc"]][lang])))
        for context in {g[:-1] for g in prob if len(g) > 1}:
            inside = sum(langid.Model._full((prob, back, floor), context + x) for x in "abc ")
            assert inside <= 1 + 1e-9
        text = " abcab "
        want = sum(math.log2(langid.Model._full((prob, back, floor), text[max(0, i - 4) : i + 1])) for i in range(1, len(text)))
        got, chars = model.score_runs([text])
        assert got[0, lang] == pytest.approx(want, rel=1e-9) and chars[0] == len(text) - 1
    pred = {r.doc_id: r.lang_pred for r in langid.predict(spark.createDataFrame([(1, "½ ² 12"), (2, "Ⅷ"), (3, "ab ba"), (4, "cb"), (5, None), (5, "cb")], "doc_id long, text string"), model).collect()}
    assert pred[1] == pred[2] == "und" and pred[3] == "a" and pred[4] == "b"


def test_url_targets_are_resolved(spark):
    rows = [("x.html", "http://h.c/a/x.html"), ("../y?p=1&amp;q=2#f", "http://h.c/y?p=1&q=2"), ("./", "http://h.c/a/"), ("/r/./s/../t", "http://h.c/r/t"), ("?z", "http://h.c/a/b?z"), ("#top", None), ("mailto:a@b.c", None), ("//o.p/q", "x://o.p/q"), ("https://u.v/w", "https://u.v/w"), ("", None)]
    got = spark.createDataFrame([(t, w) for t, w in rows], "t string, w string").select("w", url_filter.node_of(url_filter.resolved(F.col("t"), F.lit("http://h.c/a/b?old"))).alias("got"), url_filter.node_of(F.col("w")).alias("want")).collect()
    assert [r.got for r in got] == [r.want for r in got]


@pytest.mark.parametrize("stage", range(5))
def test_operators_on_empty_tables(spark, empty, small, stage):
    import corpus_pipeline

    assert not corpus_pipeline.STAGES[stage][1](spark, empty, small).collect()
    one = [bpe.digest_round_trip(empty), lm_score.score(empty, held_out(7)), pii.pii_report(empty), url_filter.judge(spark.createDataFrame([], "page_id long, url string, html string")), vector_search.top_k(spark.createDataFrame([], "vec_id long, embedding array<float>"), F.col("vec_id") % 20 == 0)][stage]
    assert not one.collect()
