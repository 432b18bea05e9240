"""Set join, vector join, mixing, page text and the pipeline against brute force."""

import math
import re

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from pathfold.llm import html, mixing, neardup, setjoin

RNG = np.random.default_rng(4)


def components(ids, linked):
    root = list(range(len(ids)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for i in range(len(ids)):
        for j in range(i):
            if linked(i, j):
                root[max(find(i), find(j))] = min(find(i), find(j))
    out = {}
    for k in range(len(ids)):
        out.setdefault(find(k), []).append(ids[k])
    return [min((x for x in out[find(k)] if x is not None), default=None) for k in range(len(ids))]


def shingles(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({c: c + 32 for c in range(65, 91)}))
    return {tuple(words[k : k + 5]) for k in range(len(words) - 4)} if len(words) >= 5 else {tuple(words)} if words else set()


def near_copies():
    out = []
    for _ in range(6):
        base = RNG.integers(0, 400, int(RNG.integers(30, 160))).astype(str).tolist()
        for _ in range(int(RNG.integers(1, 30))):
            copy = list(base)
            for _ in range(int(RNG.integers(0, 5))):
                copy[int(RNG.integers(len(copy)))] = f"Q{RNG.integers(99)}"
            out.append(" ".join(copy))
    shared = " ".join(RNG.integers(0, 400, 60).astype(str))
    out += [shared + " " + " ".join(RNG.integers(0, 9000, 40).astype(str)) for _ in range(40)]
    return [*out, None, "", "  ", "a b", "A  b\n", "one two three four five", out[0], out[0].lower()]


def test_set_join_equals_brute_force(spark):
    texts = near_copies()
    ids = RNG.permutation(len(texts)).tolist()
    docs = spark.createDataFrame([(i, t, 1, "k") for i, t in zip(ids, texts, strict=True)], "doc_id long, text string, n int, node string").repartition(5)
    sets = [shingles(t) for t in texts]
    linked = lambda i, j: bool(sets[i]) and bool(sets[j]) and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j])
    wanted = {i: (len(s), c) for i, s, c in zip(ids, sets, components(ids, linked), strict=True)}
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in setjoin.link_components(docs).collect()} == wanted
    kept = setjoin.keep_one_of_each(spark, docs, "")
    assert sorted(r.doc_id for r in kept.collect()) == sorted({c for _, c in wanted.values()}) and kept.columns == docs.columns


def test_borderline_copies_in_several_cells(spark, monkeypatch):
    monkeypatch.setattr(setjoin, "CELL_ROWS", 16)
    monkeypatch.setattr(setjoin, "MORE_LEADERS", range(2, 3))
    base = [f"w{k}" for k in range(90)]
    texts = []
    for _ in range(260):
        copy = list(base)
        for at in RNG.choice(90, int(RNG.integers(2, 6)), replace=False):
            copy[at] = f"x{RNG.integers(10_000)}"
        texts.append(" ".join(copy))
    sets = [shingles(t) for t in texts]
    linked = lambda i, j: 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j])
    wanted = dict(enumerate(components(list(range(len(texts))), linked)))
    assert 3 < len(set(wanted.values())) < 250
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    assert {r.doc_id: r.component_id for r in setjoin.link_components(docs).collect()} == wanted


def test_whole_cells_never_cut_a_cell():
    import pyarrow as pa

    h = np.sort(RNG.integers(0, 40, 3000))
    stream = [pa.RecordBatch.from_pydict({"h": h[a : a + 70], "cell": h[a : a + 70] % 3}) for a in range(0, 3000, 70)]
    parts = [t["h"].to_numpy() for t in setjoin.whole_cells(iter(stream), 200, 1 << 30)]
    assert np.concatenate(parts).tolist() == h.tolist() and len(parts) > 5
    assert all(a[-1] != b[0] for a, b in zip(parts, parts[1:], strict=False))
    assert list(setjoin.whole_cells(iter([]), 200, 1)) == []


def test_ranges_beyond_16_bits_keep_whole_hashes():
    import pyarrow as pa

    h = np.sort(RNG.integers(0, 1 << 63, 4, dtype=np.uint64) << np.uint64(1))
    for bits in (8, 16, 20):
        mask = np.uint64(0xFFFF_FFFF_FFFF >> 0) if bits >= 16 else np.uint64((1 << 64) - 1) ^ (np.uint64((1 << (64 - bits)) - 1) ^ np.uint64((1 << 48) - 1))
        for x in h:
            rows = [setjoin._rows(1, range=[int(x >> np.uint64(64 - bits))], home=[k], kind=[1], hash=[np.uint32(x & np.uint64(0xFFFFFFFF)).tobytes() + np.uint16((x >> np.uint64(32)) & np.uint64(0xFFFF)).tobytes()], who=[np.uint16(3).tobytes()]) for k in (0, 1)]
            back = setjoin._shared_of(pa.Table.from_batches(rows), bits)
            got = np.frombuffer(back["hash"][0].as_py(), np.uint64)[0]
            assert got == (x if bits >= 16 else x & mask) and np.frombuffer(back["df"][0].as_py(), np.uint32)[0] == 2


def test_set_join_of_nothing_and_of_odd_ids(spark):
    schema = "doc_id long, text string"
    assert setjoin.link_components(spark.createDataFrame([], schema)).count() == 0
    text = "a b c d e f g"
    rows = setjoin.link_components(spark.createDataFrame([(None, text), (4, text), (4, text), (None, "x"), (7, None)], schema)).collect()
    assert sorted((r.doc_id or -1, r.n_shingles, r.component_id or -1) for r in rows) == [(-1, 1, -1), (-1, 3, 4), (4, 3, 4), (4, 3, 4), (7, 0, 7)]


def test_vector_join(spark):
    base = RNG.normal(size=(40, 16))
    vectors = [b + RNG.normal(size=16) * s for b in base for s in (0, 0.02, 0.1)] + [base[0], base[0] * 7, None, [0.0] * 16, [float("nan")] * 16, [1.0, None] + [0.0] * 14, [], [1.0] * 8]
    rows = [(k, None if v is None else [None if x is None else float(np.float32(x)) for x in v]) for k, v in enumerate(vectors)]
    unit = {k: np.array(v) / np.linalg.norm(v) for k, v in rows if v and None not in v and np.isfinite(v).all() and any(v)}
    linked = lambda i, j: i in unit and j in unit and len(unit[i]) == len(unit[j]) and unit[i] @ unit[j] >= 0.9
    comp = components([k for k, _ in rows], linked)
    wanted = {k: (sum(linked(k, j) for j, _ in rows if j != k), comp[k]) for k, _ in rows}
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("copies", F.lit("x"))
    found = {r.vec_id: (r.n_links, r.component_id) for r in neardup.near_duplicates(frame).collect()}
    assert found == wanted
    assert neardup.near_duplicates(frame.where("false")).count() == 0
    assert neardup.near_duplicates(frame.where("embedding is null")).first().n_links == 0


@pytest.mark.parametrize("dim", [4, 8, 64])
def test_probes_over_many_lists(spark, monkeypatch, dim):
    """At least 20 lists: no link is lost in few dimensions, and in many nearly none."""
    monkeypatch.setattr(neardup, "PER_LIST", 12)
    base = RNG.normal(size=(150, dim))
    x = np.concatenate([b + RNG.normal(size=(4, dim)) * np.linalg.norm(b) / np.sqrt(dim) * 0.3 for b in base])
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = unit @ unit.T >= 0.9
    wanted = near.sum(axis=1) - 1
    assert len(x) // 12 >= 20 and wanted.sum() > 200
    rows = [(k, v.tolist()) for k, v in enumerate(x)]
    found = {r.vec_id: r.n_links for r in neardup.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()}
    got = np.array([found[k] for k in range(len(x))])
    assert (got <= wanted).all()
    assert (got == wanted).all() if dim <= neardup.EXACT_DIMS else got.sum() >= 0.98 * wanted.sum()


def test_code_bound_loses_no_neighbour():
    x = RNG.normal(size=(500, 32))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    index = neardup.fit_index(x, 4)
    home, _ = index.homes(x)
    codes, gap = index.encode(x, home)
    for c in range(len(index.centres)):
        own = np.flatnonzero(home == c)
        if len(own):
            assert (index.products(x, c, codes[own]) + gap[own] >= x @ x[own].T - 1e-9).all()


def documents(spark, extra=""):
    rows = [(k, f"s{0 if k % 3 else k % 7}", " ".join(["w"] * int(RNG.integers(0, 60)))) for k in range(300)]
    return spark.createDataFrame(rows + [(None, None, "a b"), (9000, None, None), (3, "s3", "w w")], "doc_id long, source string, text string")


def test_mixing(spark):
    docs = documents(spark).withColumn("whole", F.lit(1)).withColumn("tokens", F.lit(2))
    counted, plan = mixing.with_copies(docs, target_entropy=0.99, max_repeats=3.0)
    per = {r.source: r for r in plan.collect()}
    assert all(1 <= r.passes <= 3.0 + 1e-6 for r in per.values())
    w = [r.weight for r in per.values() if r.weight > 0]
    assert abs(sum(w) - 1) < 1e-4
    assert per["s0"].exponent > 0 and (-sum(x * math.log(x) for x in w) >= 0.99 * math.log(len(w)) - 1e-3 or max(r.passes for r in per.values()) > 2.99)
    rows = counted.collect()
    assert len(rows) == docs.count() and min(r._copies for r in rows) >= 1
    for s, r in per.items():
        got = sum(x._copies * len((x.text or "").split()) for x in rows if (x.source or "") == s)
        assert r.passes * r.tokens - 60 <= got <= r.passes * r.tokens + 1
    order = mixing.mixed_order(docs.select("doc_id", "source", "text"), block_tokens=2000, target_entropy=0.99, max_repeats=3.0).toPandas()
    assert len(order) == sum(r._copies for r in rows)
    share = order.pivot_table(index="block_id", columns="source", values="n_tokens", aggfunc="sum").fillna(0)
    assert (share["s0"] / share.sum(axis=1)).std() < 0.1
    repeated = mixing.repeat_by_weight(spark, docs, "")
    assert repeated.columns == docs.columns
    assert mixing.mixed_order(docs.where("false").select("doc_id", "source", "text")).count() == 0


def test_mixing_runs_no_python(spark):
    plan = mixing.mixed_order(documents(spark))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


PAGE = '<html><head><title>t</title></head><body><div id="menu"><a href="/">Home</a></div><article><h1>{0}</h1><p>Text &amp; {0}<br>more</p><p>Follow us daily</p></article><div class="sidebar">{0}</div><footer>f</footer></body></html>'


def test_page_text(spark):
    rows = [(k, f"http://site.example/{k}", PAGE.format(f"story {k} " + "word " * 30)) for k in range(8)]
    rows += [(100, None, "<p>alone</p>"), (101, "http://x.example", None), (102, "http://x.example", ""), (103, "http://x.example/y", "<div>" * 3000 + "deep")]
    found = {r.page_id: r for r in html.extract_pages(spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("host", F.lit(1))).collect()}
    words = ("story 3 " + "word " * 30).strip()
    assert found[3].text == f"{words} Text & {words} more"  # the line that all pages of the host share is wrapper
    assert [found[k].text for k in (100, 101, 102, 103)] == ["alone", "", "", "deep"] and found[3].n_chars == len(found[3].text)
    assert html.extract_pages(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_copies_of_a_plain_page_keep_their_text(spark):
    plain = "<html><body><div>Masthead</div><p>{0} is told here</p><p>and {0} goes on</p></body></html>"
    copied = [(k, "https://a.org/x", plain.format("copy")) for k in range(40)]
    others = [(100 + k, "https://a.org/y", plain.format(f"other {k}")) for k in range(4)]
    same = [(200 + k, "https://b.org/", f"<html><body><p>The only text</p><!-- {k} --></body></html>") for k in range(5)]
    found = {r.page_id: r.text for r in html.extract_pages(spark.createDataFrame(copied + others + same, "page_id long, url string, html string")).collect()}
    assert {found[k] for k in range(40)} == {"copy is told here and copy goes on"}
    assert [found[100 + k] for k in range(4)] == [f"other {k} is told here and other {k} goes on" for k in range(4)]
    assert {found[200 + k] for k in range(5)} == {"The only text"}


def test_names_behind_long_class_lists_count():
    long = "col-xs-12 col-sm-12 col-md-8 col-lg-8 offset-lg-2 section-wrapper"
    page = "<body><div class='{0}' id='{1}'><p>Kept words</p></div><div class='{0}' id='{2}'><p>Other words</p></div></body>"
    assert html.main_text(html.parse(page.format(long, "text1", "comments"))) == "Kept words"
    assert html.main_text(html.parse(page.format(long, "content", "more"))) == "Kept words"
    assert html.main_text(html.parse(f"<body><p>Kept words</p><div class='{long} sidebar'>Other words</div></body>")) == "Kept words"
    assert len(html._traits("div", f" class='{long}' id='content'")[0]) == 60


def test_tree_matching_aligns_moved_and_new_parts():
    a = html.skeleton(html.parse("<body><div class=x><p>1</p></div><ul><li>2</li></ul></body>"))[0]
    b = html.skeleton(html.parse("<body><div class=new>0</div><div class=x><p>1</p><p>3</p></div><ul><li>2</li></ul></body>"))[0]
    assert html._matches(a, a)[0] == 6 and html.merge(a, b) == b
    assert html.slots(html.merge(a, b), a) == [0, 1, 3, 4, 5, 6]


@pytest.mark.parametrize("name", ["op3_vector_neardup", "op7_source_mixing", "op10_jaccard_components"])
def test_sql(spark, name):
    from pathfold.llm.queries import ORACLES, QUERIES

    d, db = "/root/testdata/sf0.001", duckdb.connect()
    for t in ("documents", "embeddings"):
        db.execute(f"create view {t} as select * from '{d}/{t}.parquet'")
    a, b = QUERIES[name](spark, d).toPandas(), db.execute(ORACLES[name]).df()
    c = sorted(a.columns)
    assert c == sorted(b.columns) and sorted(map(repr, a[c].astype(object).values.tolist())) == sorted(map(repr, b[c].astype(object).values.tolist()))


def test_stages_on_odd_rows_and_empty_tables(spark):
    """Null ids and texts, repeated rows, clashing column names; an empty table stays empty."""
    import corpus_pipeline as pipeline

    d = "/root/testdata/sf0.001"
    text = "the people of this house have light and water over there with them in the evening of the day"
    rows = [(1, text, "en", "a", 5), (1, text, "en", "a", 5), (None, text, None, None, None), (None, None, "en", "a", 0), (2, "", "en", "b", 0), (3, None, None, "b", None), (4, text + " again", "en", None, 7)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for column in ("_toxicity", "_lang", "score", "node", "comp", "_copies", "class", "range"):
        docs = docs.withColumn(column, F.lit("x")) if column in ("score", "node", "comp", "class", "range") else docs
    for name, stage in pipeline.STAGES:
        out = stage(spark, docs, d)
        kept = out.collect()
        assert stage(spark, docs.where("false"), d).count() == 0, name
        if name != pipeline.STAGES[-1][0]:
            assert out.columns == docs.columns and {r.doc_id for r in kept} <= {1, 2, 3, 4, None}, name
        else:
            assert {r.doc_id for r in kept} == {1, 2, 3, 4, None}
        if name == "toxicity":
            assert len(kept) == len(rows)  # nothing toxic here, and empty texts stay
        if name == "ngram_jaccard_join":
            assert sum(r.doc_id == 1 for r in kept) == 1 and {r.doc_id for r in kept} == {1, 2, 3, None}


def test_pipeline(spark):
    import corpus_pipeline as pipeline

    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    before = {r.doc_id: r.text for r in docs.collect()}
    for name, stage in pipeline.STAGES[:-1]:
        out = stage(spark, docs, d)
        assert out.columns == docs.columns, name
        assert {r.doc_id for r in out.collect()} <= set(before)
        docs = out
    assert pipeline.run(spark, d).agg(F.countDistinct("doc_id")).first()[0] == docs.select("doc_id").distinct().count()


def test_components_in_one_task_and_in_rounds(spark):
    from pathfold.llm.components import components

    pairs = [(int(a), int(b)) for a, b in RNG.integers(0, 300, (220, 2))] + [(k, k + 1) for k in range(1000, 1040)]
    edges = spark.createDataFrame(pairs, "a long, b long")
    one, many = ({r.node: r.comp for r in components(edges, one_task=n)[0].collect()} for n in (10**6, 0))
    assert one == many and one[1040] == 1000
    assert components(edges.where("false"))[0].count() == 0
