"""Edge cases of every operator, and brute force where SQL has no say."""

import hashlib
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from facetgraph.llm import license_scan, line_dedup, mixing, near_dup, packing, suffix_dedup, toxicity, url_filter, vector_search

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, slot string"
LINE = "this line is long enough to count as shared by many"
BASE = " ".join(f"word{i}" for i in range(60))


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(1, None), (2, ""), (3, "one two"), (3, "one two"), (None, BASE), (4, BASE), (5, BASE + " tail"), (6, "x" * 30_000), (7, "Mit under the MIT License.\nLicensed under the Apache License, Version 2.0.")]
    rows += [(10 + i, f"own {i}\n {LINE.upper()} \nend") for i in range(6)]
    return spark.createDataFrame([(i, t, None, "s" if t else None, None, "clash") for i, t in rows], SCHEMA)


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def _words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", (t or "").lower())


def test_url_rules_and_terms(spark):
    u = [(1, "https://m.example.com/en/7"), (2, "http://a.com/en/x"), (3, None), (4, "nothing"), (5, "http://x.org/a-porn-b"), (6, "http://x.org/pornography"), (7, "HTTP://EXAMPLE.NET/de/8?q"), (8, "http://x.org/poker?dating=1"), (8, "http://x.org/poker?dating=1")]
    got = url_filter.judge_urls(spark.createDataFrame(u, "page_id long, url string")).collect()
    assert [(r.host, r.path, r.rule, r.verdict) for r in got] == [("m.example.com", "/en/7", "example.com/en/7", "allow"), ("a.com", "/en/x", "com/en/", "block"), ("", "", None, "allow"), ("", "", None, "allow"), ("x.org", "/a-porn-b", None, "block"), ("x.org", "/pornography", None, "allow"), ("example.net", "/de/8", "example.net/de/8", "block"), ("x.org", "/poker", None, "block"), ("x.org", "/poker", None, "block")]


def test_url_vocabulary_and_odd_tables(spark):
    long = "http://x.org/" + "a" * 100_000 + "/casino"
    df = spark.createDataFrame([(None, long, 1, "h"), (1, "http://x.org/?utm_source=feed&ref=rss", 2, "h")], "page_id long, url string, _u int, host string")
    got = {r.page_id: r.verdict for r in url_filter.judge_urls(df).collect()}
    assert got == {None: "block", 1: "allow"} and url_filter.judge_urls(df.limit(0)).count() == 0
    terms = url_filter.read_vocabulary()
    assert len(terms) > 60 and not {"utm", "ref", "feed"} & set(terms) and set(terms.values()) == {1.0, 0.5}


def test_clashing_names(spark):
    df = spark.createDataFrame([(i, f"{LINE}\nown {i}", "s", 1, 2, 3) for i in range(6)], "doc_id long, text string, source string, x long, y long, z long")
    line = line_dedup.dedup_lines(df.selectExpr("doc_id", "text", "x _doc", "y _lines", "z _text", "x _lost", "y __kept", "z n_lines"))
    assert line.columns == ["doc_id", "text", "_doc", "_lines", "_text", "_lost", "__kept", "n_lines", "n_dropped"]
    assert sorted((r.doc_id, r.n_dropped, r._doc) for r in line.collect()) == [(i, int(i < 5), 1) for i in range(6)]
    mixed = mixing.mix_sources(df.selectExpr("doc_id", "source", "x _source", "y _mark", "z _s", "x _first", "y _rank", "z slot", "x _SLOTS", "y _run"))
    assert mixed.columns == ["doc_id", "source", "_source", "_mark", "_s", "_first", "_rank", "_SLOTS", "_run", "block", "slot", "place"] and len({(r.slot, r.place) for r in mixed.collect()}) == 6
    packed = packing.pack_pieces(df.selectExpr("doc_id", "100L length", "x _shard", "y _open", "z offset", "x _Step"))
    assert packed.columns == ["doc_id", "length", "_shard", "_open", "_Step", "sequence_id", "offset"] and sorted(r.offset for r in packed.collect()) == [0, 100, 200, 300, 400, 500]
    ordered = packing.pack_pieces(df.selectExpr("doc_id", "0 piece", "100L length", "doc_id _step", "y _row", "z _parts"), order="doc_id")
    assert ordered.count() == 6 and ordered.columns == ["doc_id", "piece", "length", "_step", "_row", "_parts", "sequence_id", "offset"]


def test_line_dedup(docs, empty):
    got = {r.doc_id: r for r in line_dedup.dedup_lines(docs).collect()}
    assert got[1].text == "" and got[1].n_lines == 1
    assert got[10].text == "own 0\nend" and got[10].n_dropped == 1 and got[15].n_dropped == 0
    assert line_dedup.dedup_lines(docs).count() == docs.count() and line_dedup.dedup_lines(empty).count() == 0


def test_near_duplicates_against_brute_force(docs, empty, spark):
    got = {(r.doc_id, r.n_shingles, r.component_id) for r in near_dup.near_duplicates(docs).collect()}
    assert (1, 0, 1) in got and (2, 0, 2) in got and (3, 1, 3) in got and (4, 56, 4) in got and (5, 57, 4) in got and (None, 56, 4) in got
    assert near_dup.near_duplicates(empty).count() == 0
    rng = np.random.default_rng(1)
    base = [f"v{i}" for i in range(80)]
    texts = []
    for i in range(150):
        w = list(base)
        for k in rng.integers(0, 80, rng.integers(0, 6)):
            w[k] = f"e{i}_{k}"
        texts.append((i, " ".join(w)))
    sets = [{tuple(w[k : k + 5]) for k in range(len(w) - 4)} for w in (_words(t) for _, t in texts)]
    label = list(range(150))
    for i in range(150):
        for j in range(i):
            if 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]) and label[i] != label[j]:
                a, b = sorted((label[i], label[j]))
                label = [a if x == b else x for x in label]
    old = near_dup.BLOCK_NODES
    near_dup.BLOCK_NODES = 40  # pairs of blocks
    try:
        got = {r.doc_id: r.component_id for r in near_dup.near_duplicates(spark.createDataFrame(texts, "doc_id long, text string")).collect()}
    finally:
        near_dup.BLOCK_NODES = old
    assert got == dict(enumerate(label))


def test_verify_links_sets_passed_over_before():
    from itertools import permutations

    core, x, y, z = range(72), range(100, 113), range(200, 215), range(300, 310)
    chain = [{*core, *x, *y}, {*core, *x}, {*core, *z}, {*core}, {*core, *z, 400}]
    orders = [[chain[i] for i in o] for o in permutations(range(5))]
    rng = np.random.default_rng(3)
    for _ in range(100):  # small groups, each set a few steps from another
        sets = [set(range(1000 * g, 1000 * g + 40)) for g in range(2)]
        for i in range(22):
            s = set(sets[rng.integers(len(sets))])
            s -= set(rng.choice(sorted(s), rng.integers(0, 5), replace=False).tolist())
            sets.append(s | {5000 + 10 * i + k for k in range(rng.integers(0, 5))})
        orders.append([sets[i] for i in rng.permutation(len(sets))])
    for sets in orders:
        got = near_dup.verify(np.array([len(s) for s in sets]), [np.array(sorted(s), np.uint64) for s in sets])
        want = list(range(len(sets)))
        for i, a in enumerate(sets):
            for j, b in enumerate(sets[:i]):
                if 100 * len(a & b) >= 80 * len(a | b):
                    want = [want[j] if w == want[i] else w for w in want]
        assert len(set(zip(got.tolist(), want, strict=True))) == len(set(got.tolist())) == len(set(want))


def test_packing_round_trip(docs, empty):
    from tokenizers import Tokenizer

    from facetgraph import _tokenizer_assets

    pieces = packing.tokenized_pieces(docs)
    got = packing.pack_pieces(pieces).collect()
    tok = Tokenizer.from_file(_tokenizer_assets.path(packing.VOCABULARY))
    assert sum(r.length for r in got) == sum(len(tok.encode(r.text or "", add_special_tokens=False).ids) + 1 for r in docs.collect())
    by: dict = {}
    for r in got:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for places in by.values():
        at = 0
        for off, n in sorted(places):
            assert off == at
            at += n
        assert at <= packing.CAPACITY
    assert packing.pack_pieces(packing.tokenized_pieces(empty)).count() == 0


def test_ids_are_those_of_the_unchanged_tokenizer(spark):
    import zlib

    from tokenizers import Tokenizer

    from facetgraph import _tokenizer_assets

    texts = ["a <|endoftext|> b", "<|endoftext|>", "it's<|endoftext|><|endoftext|>  \n x", "<|endoftext| >", None, "", "plain text, they'll\u00a0go 12", "word <|endoftext|> " * 900]
    tok = Tokenizer.from_file(_tokenizer_assets.path(packing.VOCABULARY))
    want = set()
    for i, t in enumerate(texts):
        ids = np.array([*tok.encode(t or "", add_special_tokens=False).ids, packing.END_ID], "<u4")
        cut = [0, *range((len(ids) - 1) % packing.CAPACITY + 1, len(ids) + 1, packing.CAPACITY)]
        want |= {(i, k, a, b - a, zlib.crc32(ids[a:b].tobytes())) for k, (a, b) in enumerate(zip(cut[:-1], cut[1:], strict=True))}
    got = packing.tokenized_pieces(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    assert {tuple(r) for r in got} == want and len(got) == len(want)


def test_swap_search_empties_bins():
    sizes = np.array([6, 5, 5, 4, 4, 3, 3])
    bins = packing.swap_search([[0], [1, 3], [2, 4], [5, 6]], sizes, 10)
    assert len(bins) == 3 and sorted(i for b in bins for i in b) == list(range(7))


def test_swap_search_leaves_no_step():
    rng = np.random.default_rng(2)
    for _ in range(12):
        size, cap = rng.integers(1, 60, 60), 100
        bins = packing.swap_search(packing.best_fit(size, cap), size, cap)
        fill = [int(size[b].sum()) for b in bins]
        assert sorted(i for b in bins for i in b) == list(range(60)) and max(fill) <= cap
        if len(bins) == -(-int(size.sum()) // cap):
            continue
        for a, own in enumerate(bins):
            takes = [int(size[i]) for i in own] + [int(size[i] + size[j]) for k, i in enumerate(own) for j in own[:k]]
            for b, other in enumerate(bins):
                if a != b and fill[a] <= fill[b] < cap and fill[a] < cap:
                    assert not any(0 < s - g <= cap - fill[b] for s in takes for g in (0, *map(int, size[other])))


def test_pfair_deviation_and_whole_mix(docs, empty):
    for u in ([3, 5, 2], [1, 99], [7, 7, 1]):
        seen, total = [0] * len(u), sum(u)
        for t, s in enumerate(mixing.schedule_period(u)):
            seen[s] += 1
            assert all(abs(c - w * (t + 1) / total) < 1 for c, w in zip(seen, u, strict=True))
    got = mixing.mix_sources(docs, {"s": 3, None: 1}, block_rows=2).collect()
    assert len(got) == docs.count() and len({(r.slot, r.place) for r in got}) == len(got)
    assert sorted({r.slot for r in got}) == list(range(len({r.slot for r in got})))
    assert mixing.mix_sources(empty).count() == 0


def test_mix_keeps_exact_shares_over_a_long_run(spark):
    from fractions import Fraction

    rng = np.random.default_rng(5)
    hot = {"hot": 50_000, **{f"t{i:03d}": 1 + i % 3 for i in range(200)}}
    runs = [{f"s{i:02d}": int(n) for i, n in enumerate(rng.integers(500, 4000, 20))}, hot, {"a": 5, "b": 300, "c": 7}]
    for blocks in runs:
        weights = {s: 16 * n if blocks is hot else (16 * n) ** 0.5 for s, n in blocks.items()}
        slots = mixing.plan_slots(blocks, mixing.whole_weights(weights))
        order = np.empty(sum(blocks.values()), object)
        for s, at in slots.items():
            assert len(at) == blocks[s] and list(at) == sorted(at)
            order[np.array(at)] = s
        assert None not in order
        # The ideal, plainly: unfinished sources by their weights between the slots at which one is used up.
        had, t, live = dict.fromkeys(blocks, Fraction(0)), Fraction(0), set(blocks)
        exact, ideal = {s: Fraction(w) for s, w in weights.items()}, []
        while live:
            total = sum(exact[s] for s in live)
            step = min((blocks[s] - had[s]) / exact[s] for s in live) * total
            ideal.append((t, dict(had), {s: exact[s] / total if s in live else 0 for s in blocks}))
            had = {s: h + exact[s] * step / total if s in live else h for s, h in had.items()}
            t, live = t + step, {s for s in live if had[s] < blocks[s]}
        starts = np.array([float(x[0]) for x in ideal])
        for s in blocks:
            after = np.arange(1, len(order) + 1)
            k = np.searchsorted(starts, after) - 1
            want = np.array([float(h[s]) for _, h, _ in ideal])[k] + np.array([float(w[s]) for _, _, w in ideal])[k] * (after - starts[k])
            assert np.abs(np.cumsum(order == s) - want).max() < 1 + 1e-6
    rows = spark.range(40_000).select(F.col("id").alias("doc_id"), F.when(F.col("id") < 39_990, F.lit("hot")).otherwise(F.concat(F.lit("t"), F.col("id").cast("string"))).alias("source"))
    got = mixing.mix_sources(rows, {"hot": 39_990, **{f"t{i}": 1 for i in range(39_990, 40_000)}}).collect()
    assert len({(r.slot, r.place) for r in got}) == 40_000 and {r.slot for r in got} == set(range(2510))
    # A tiny source gets its block where its own weight says, not at the smallest share of a grid.
    assert max(r.slot for r in got if r.source != "hot") > 2000


def test_toxicity_held_out(spark, docs, empty):
    rng = np.random.default_rng(3)
    rows, bad = [], ["idiot", "scum", "moron"]
    for i in range(400):
        w = [f"w{k}" for k in rng.integers(0, 200, 60)]
        if i % 4 == 0:
            w[:2] = rng.choice(bad, 2)
        rows.append((i, " ".join(w), int(i % 4 == 0)))
    df = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    model = toxicity.fit_from_tables(df.filter("doc_id < 300").drop("toxic"), df.select("doc_id", "toxic"))
    got = toxicity.score_toxicity(df.filter("doc_id >= 300").drop("toxic"), model).collect()
    assert all(r.toxic == int(r.doc_id % 4 == 0) for r in got) and len(model.cuts) == 1
    assert toxicity.score_toxicity(docs, model).count() == docs.count() and toxicity.score_toxicity(empty, model).count() == 0
    none = toxicity.fit_from_tables(docs, df.select("doc_id", "toxic").limit(0))
    assert toxicity.score_toxicity(docs, none).agg(F.max("toxic")).first()[0] == 0
    every = toxicity.fit_from_tables(df, df.select("doc_id", F.lit(1).alias("toxic")))
    assert toxicity.score_toxicity(docs, every).agg(F.min("toxic")).first()[0] == 1
    odd = df.select("doc_id", "text", F.lit("x").alias("_words"), F.lit(9).alias("grade"), F.lit("y").alias("Words"))
    kept = toxicity.score_toxicity(odd, model)
    assert kept.columns == ["doc_id", "text", "_words", "Words", "severity", "grade", "p_toxic", "toxic"] and kept.agg(F.max("grade")).first()[0] == 1


def test_ordered_grades_share_weights(spark):
    rng = np.random.default_rng(4)
    words = {0: ["fine", "nice"], 1: ["rude", "dull"], 2: ["rude", "vile"], 3: ["vile", "foul"]}
    rows = []
    for i in range(1200):
        g = int(rng.integers(0, 4))
        rows.append((i, " ".join([*rng.choice(words[g], 3), *(f"w{k}" for k in rng.integers(0, 300, 40))]), g))
    df = spark.createDataFrame([*rows, (0, "a second text of an id", 0), (None, "no id", 3), (5000, "no grade", None)], "doc_id long, text string, level int")
    model = toxicity.fit_from_tables(df.filter("doc_id < 900 or doc_id is null"), df.select("doc_id", "level"), grade_col="level")
    assert len(model.cuts) == 3 and (np.diff(model.cuts) > 0).all()
    got = toxicity.score_toxicity(df.filter("doc_id between 900 and 1199"), model).collect()
    mean = [np.mean([r.severity for r in got if r.level == g]) for g in range(4)]
    assert all(b - a > 0.4 for a, b in zip(mean[:-1], mean[1:], strict=True)), mean
    assert np.mean([abs(r.grade - r.level) <= 1 for r in got]) > 0.97 and np.mean([r.grade == r.level for r in got]) > 0.7


def test_license_scan(docs, empty):
    got = {r.doc_id: r for r in license_scan.scan_licenses(docs).collect()}
    assert got[7].base_labels == "apache-2,mit" and got[7].n_base == 2 and got[7].first_word == 1 and got[7].score == 1.0
    assert got[1].n_words == 0 and got[1].labels == "" and got[1].first_word is None
    assert license_scan.scan_licenses(empty).count() == 0


def test_license_notice_over_several_lines(spark):
    import textwrap

    notices = {(lab, i): t for lab, ts in license_scan.TEMPLATES.items() for i, t in enumerate(ts)}
    rows, want = [], []
    for (lab, _), t in notices.items():
        for form in (t, f"some words stand here before it in the same paragraph {t} and others go on behind it as prose does"):
            for width in (24, 72):
                for mark in ("", " * "):
                    rows.append((len(rows), "Title\n\n" + "\n".join(mark + x for x in textwrap.wrap(form.capitalize(), width)) + "\n\nend"))
                    want.append(lab)
    # Words that stand far from each other, and words on both sides of a blank line, are no notice.
    far = "licensed " + "x " * 40 + "\nunder cc " + "y " * 40 + "\nby nc " + "z " * 40 + "\n4 0"
    rows += [(len(rows), far), (len(rows) + 1, notices["bsd-3", 0].replace(" with ", "\n *\nwith "))]
    got = {r.doc_id: r for r in license_scan.scan_licenses(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, lab in enumerate(want):
        assert lab in got[i].labels.split(",") and got[i].score == 1.0, rows[i]
    assert got[len(want) + 1].labels == "" and got[len(want)].labels == "" and got[len(want)].score == 0


def test_vectors_against_brute_force(spark):
    rng = np.random.default_rng(5)
    rows = [(i, [float(x) for x in rng.normal(size=20)], "x") for i in range(300)] + [(300, [0.0] * 20, "x"), (301, None, "x"), (302, [float("nan")] * 20, "x"), (None, [1.0] * 20, "x"), (303, rng.normal(size=3).tolist(), "x")]
    rows += [(400 + i, rows[0][1], "x") for i in range(30)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, rank string")
    ok = [(i, np.float32(v).astype(float)) for i, v, _ in rows if i is not None and v is not None and np.isfinite(v).all() and len(v) == 20]
    ids, m = np.array([i for i, _ in ok]), np.array([v for _, v in ok])
    near = {}
    for r in vector_search.nearest_by_cosine(df).collect():
        near.setdefault(r.query_id, []).append((r.rank, r.vec_id))
    for q in [i for i in ids if i % 50 == 0 and i != 300]:
        v = m[ids == q][0]
        s = np.round(m @ v / np.linalg.norm(v) / np.maximum(np.linalg.norm(m, axis=1), 1e-12), 12)
        best = [int(i) for i in ids[np.lexsort((ids, -s))] if i not in (q, 300)][:5]
        assert [v for _, v in sorted(near[q])] == best
    top = {}
    for r in vector_search.top_products(df).collect():
        top.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    z = np.floor(64 * m).astype(int)
    for q in [i for i in ids if i % 20 == 0]:
        s = z @ z[ids == q][0]
        best = [(int(i), int(s[k])) for k, i in ((k, ids[k]) for k in np.lexsort((ids, -s))) if i != q][:20]
        assert [(v, s) for _, v, s in sorted(top[q])] == best
    assert vector_search.nearest_by_cosine(df.limit(0)).count() == 0 and vector_search.top_products(df.limit(0)).count() == 0


def test_vectors_over_many_blocks_and_odd_values(spark):
    rng = np.random.default_rng(6)
    rows = [(i % 500, [float(x) for x in rng.normal(size=6)]) for i in range(600)]
    rows += [(50, rows[0][1])] * 30 + [(700, [float("inf")] * 6), (800, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (850, rng.normal(size=3000).tolist()), (851, rng.normal(size=3000).tolist())]
    big = [(1000 + 50 * i, [x * 1e200 for x in rows[i][1]]) for i in range(4)]
    df = spark.createDataFrame(rows + big, "vec_id long, embedding array<double>")
    old = vector_search.BLOCK_ROWS, vector_search.QUERY_BLOCK, vector_search.TILE_ROWS, vector_search.QUERY_ROWS
    vector_search.BLOCK_ROWS, vector_search.QUERY_BLOCK, vector_search.TILE_ROWS, vector_search.QUERY_ROWS = 64, 8, 16, 3
    try:
        near, top = vector_search.nearest_by_cosine(df).collect(), vector_search.top_products(df).collect()
    finally:
        vector_search.BLOCK_ROWS, vector_search.QUERY_BLOCK, vector_search.TILE_ROWS, vector_search.QUERY_ROWS = old
    part = [(i, np.array(v)) for i, v in rows + big if len(v) == 6 and None not in v and np.isfinite(v).all()]
    unit = [(i, v / np.abs(v).max()) for i, v in part]
    cosine = lambda a, b: float(a @ b / np.sqrt(a @ a) / np.sqrt(b @ b))
    want = sorted((i, k, c) for i, v in unit if i % 50 == 0 for k, (s, c) in enumerate(sorted((-round(cosine(v, w), 9), j) for j, w in unit if j != i)[:5], 1))
    assert sorted((r.query_id, r.rank, r.vec_id) for r in near if r.query_id != 850) == want
    assert [(r.query_id, r.vec_id) for r in near if r.query_id == 850] == [(850, 851)]
    whole = [(i, [int(np.floor(64 * x)) for x in v]) for i, v in part]
    clip = lambda s: max(-(2**63), min(2**63 - 1, s))
    want = sorted((i, k, c, -s) for i, v in whole if i % 20 == 0 for k, (s, c) in enumerate(sorted((-clip(sum(a * b for a, b in zip(v, w, strict=True))), j) for j, w in whole if j != i)[:20], 1))
    assert sorted((r.query_id, r.rank, r.vec_id, r.score) for r in top) == want


def test_license_join_against_brute_force(spark):
    rng = np.random.default_rng(8)
    templates = {f"t{i}": [" ".join(rng.permutation([f"w{k}" for k in rng.choice(40, rng.integers(3, 12), replace=False)]))] for i in range(12)}
    rows = [(i, " ".join(f"w{k}" for k in rng.integers(0, 44, rng.integers(1, 30)))) for i in range(400)]
    got = {r.doc_id: (r.labels, round(r.score, 9)) for r in license_scan.scan_licenses(spark.createDataFrame(rows, "doc_id long, text string"), phrases={}, templates=templates).collect()}
    for i, t in rows:
        hits = {lab: len(set(t.split()) & set(x[0].split())) / len(x[0].split()) for lab, x in templates.items()}
        hits = {lab: c for lab, c in hits.items() if c >= 0.8}
        assert got[i] == (",".join(sorted(hits)), round(max(hits.values(), default=0), 9))


def test_suffix_dedup_against_brute_force(spark, docs, empty):
    rng = np.random.default_rng(7)
    text = lambda n: "".join(rng.choice(list("abcdé "), n))
    common, rows = text(700), []
    for i in range(12):
        rows.append((i, text(300) + (common[50 * (i % 4) :] if i % 2 else "") + text(rng.integers(0, 500)) + (common[:420] if i % 3 == 0 else "")))
    rows += [(20, rows[1][1]), (20, rows[1][1]), (21, "z" * 1500), (22, None)]
    seen: dict = {}
    data = [(t or "").encode() for _, t in rows]
    for d, b in enumerate(data):
        for p in range(len(b) - 399):
            seen.setdefault(b[p : p + 400], []).append((d, p))
    gone = [np.zeros(len(b), bool) for b in data]
    for places in seen.values():
        if len(places) > 1:
            for d, p in places:
                gone[d][p : p + 400] = True
    want = sorted((i or 0, len(b), int(g.sum()), hashlib.sha256(np.frombuffer(b, np.uint8)[~g].tobytes()).hexdigest()) for (i, _), b, g in zip(rows, data, gone, strict=True))
    got = suffix_dedup.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r.doc_id, r.n_bytes, r.n_removed, hashlib.sha256(bytes(r.kept)).hexdigest()) for r in got) == want
    assert suffix_dedup.remove_repeats(empty).count() == 0 and suffix_dedup.remove_repeats(docs).count() == docs.count()


def test_shared_passages_against_brute_force(spark):
    rng = np.random.default_rng(11)
    say = lambda n: [f"w{x}" for x in rng.integers(0, 5000, n)]
    common, rows = say(51), []
    for i in range(40):
        n = (0, 51, 43, 60, 47)[i % 5]
        shared = (common + say(9))[:n] if n != 43 else common[:43]
        rows.append((i if i % 7 else None, " ".join([*say(rng.integers(0, 80)), *(x.upper() if i % 2 else x for x in shared), *say(rng.integers(0, 80))]).replace(" w1", "\n  w1")))
    rows += [(100, " ".join(say(300))), (101, "short"), (102, None), (103, "x " * 300), (104, rows[36][1]), (104, rows[36][1])]
    words = [tuple(re.findall(r"[^\x20\x09-\x0D]+", (t or "").lower())) for _, t in rows]
    held = {k: [{w[p : p + k] for p in range(len(w) - k + 1)} for w in words] for k in (44, 51)}
    meets = lambda k, i: any(held[k][i] & held[k][j] for j in range(len(rows)) if j != i)
    frame = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = {(r.doc_id, r.n_bytes): r.shared_passage for r in suffix_dedup.remove_repeats(frame).collect()}
    for i, (d, t) in enumerate(rows):
        flag = got[d, len((t or "").encode())]
        assert flag >= meets(51, i) and flag <= meets(44, i), (i, flag)
    assert {0, 1} == set(got.values())


def test_multikey_quicksort():
    rng = np.random.default_rng(9)
    words = [rng.integers(0, 5, 5000).astype(np.uint64), rng.integers(0, 50, 5000).astype(np.uint64)]
    order = suffix_dedup.multikey_quicksort(words, small=16)
    assert (np.diff((words[0] * 100 + words[1])[order].astype(int)) >= 0).all() and len(set(order)) == 5000


def test_pipeline_stage_columns(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = corpus_pipeline.drop_lines(spark, corpus_pipeline.drop_toxic(spark, docs, sf), sf)
    assert kept.columns == docs.columns and 0 < kept.count() <= docs.count()


def test_pipeline_stages_on_odd_tables(spark, sf, docs):
    import corpus_pipeline as p

    own = spark.read.parquet(f"{sf}/documents.parquet").limit(0)
    odd = docs.selectExpr("doc_id", "text", "lang", "source", "n_chars", "1 toxic", "2 _doc", "3 n_lines", "4 _n", "5 block", "6 _words", "7 grade", "8 `a.b`")
    for name, stage in p.STAGES[:3]:
        out = stage(spark, odd, sf)
        assert out.columns == odd.columns, name
        assert out.select("`a.b`", "grade", "block").distinct().collect()[0] == (8, 7, 5)
        assert stage(spark, odd.limit(0), sf).count() == 0 and stage(spark, own, sf).count() == 0
    assert p.drop_toxic(spark, odd, sf).count() <= odd.count() and p.drop_lines(spark, odd, sf).count() == odd.count()
    kept = [r.doc_id for r in p.drop_near_duplicates(spark, odd, sf).collect()]
    # 3 stands in two equal rows, 5 is close to 4; the row without an id stays.
    assert sorted(kept, key=lambda i: i or 0) == [None, 1, 2, 3, 4, 6, 7, *range(10, 16)]
    mixed = p.mix(spark, odd, sf)
    assert mixed.columns == [*odd.columns, "mix_order"] and mixed.count() == odd.count() == mixed.select("mix_order").distinct().count()
    packed = p.pack(spark, mixed, sf)
    assert packed.columns == ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"] and packed.count() >= odd.count()
    assert p.pack(spark, p.mix(spark, own, sf), sf).count() == 0


def test_one_id_for_several_texts(spark, sf):
    import corpus_pipeline

    rows = [(1, BASE), (1, BASE), (1, BASE + " tail"), (2, BASE + " more"), (3, "one text"), (3, "another text"), (3, "one text"), (4, ""), (4, None)]
    rows += [(9, "one id in most rows")] * 3000
    got = corpus_pipeline.drop_near_duplicates(spark, spark.createDataFrame(rows, "doc_id int, text string"), sf).collect()
    assert [r.text for r in got if r.doc_id == 9] == ["one id in most rows"]
    got = [r for r in got if r.doc_id != 9]
    assert sorted(r.doc_id for r in got) == [1, 3, 3, 4] and {r.text for r in got if r.doc_id == 3} == {"one text", "another text"}


def test_scratch_goes(spark, sf):
    import os

    from facetgraph.llm import common

    mark = common.scratch()
    a, b = common.materialise(spark.range(5).toDF("x")), common.materialise(spark.range(0).toDF("x"))
    folder = lambda d: d.scratch_path.removeprefix("file:").replace("//", "/")
    assert os.path.isdir(folder(a))
    common.drop_scratch(mark, keep=b)
    assert not os.path.isdir(folder(a)) and os.path.isdir(folder(b)) and b.count() == 0


def test_pipeline_sequences_follow_the_mix(spark, sf):
    import corpus_pipeline

    text = "some text of a document " * 20
    rows = [(i, f"{i} {text * (1 + i % 7)}", "en", "rare" if i % 10 == 0 else "hot", 0) for i in range(2000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    old = packing.SHARD_PIECES
    packing.SHARD_PIECES = 100
    try:
        got = corpus_pipeline.pack(spark, corpus_pipeline.mix(spark, docs, sf), sf).collect()
    finally:
        packing.SHARD_PIECES = old
    assert sorted((r.doc_id, r.piece) for r in got) == [(i, 0) for i in range(2000)]
    assert all(sum(r.length for r in got if r.sequence_id == s) <= packing.CAPACITY for s in {r.sequence_id for r in got[:200]})
    rare = [r.doc_id % 10 == 0 for r in sorted(got, key=lambda r: (r.sequence_id, r.offset))]
    # Weights 3 to 1 until the rare source is used up, after 800 documents.
    for lo in (0, 200, 400):
        assert 35 <= sum(rare[lo : lo + 200]) <= 65
    assert sum(rare[1100:]) <= 10


def test_tokenizer_holds_little_and_forgets_rightly(monkeypatch):
    import tracemalloc

    from facetgraph import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path(packing.VOCABULARY)
    rng = np.random.default_rng(5)
    letters = np.array(list("abcdefgh  é9"))
    texts = ["".join(letters[rng.integers(0, len(letters), n)]) for n in rng.integers(0, 300, 200)] + [None, "", "x" * 700]
    monkeypatch.setattr(packing, "_CACHE_ENTRIES", 900)
    monkeypatch.setattr(packing, "_LATE_ENTRIES", 50, raising=False)
    monkeypatch.setattr(packing, "ENCODE_CHARS", 500, raising=False)
    tok, whole = packing.CachedTokenizer(path), Tokenizer.from_file(path)
    for _ in range(2):
        assert [x.tolist() for x in tok.encode(texts)] == [whole.encode(t or "", add_special_tokens=False).ids for t in texts]
    monkeypatch.undo()
    tok, long = packing.CachedTokenizer(path), ["word " * 800] * 1000
    tok.encode(long[:1])
    tracemalloc.start()
    ids = tok.encode(long)
    most = tracemalloc.get_traced_memory()[1] - sum(x.nbytes for x in ids)
    tracemalloc.stop()
    assert most < 100e6  # 1000 texts at once took several times that
