"""Every opN_ query over small tables, by the columns that it returns, against brute force."""

import hashlib
import random

import numpy as np
import pytest
from test_decontaminate import brute as brute_hits
from test_decontaminate import data
from test_html_text import PAGE
from test_language_model import brute as brute_scores
from test_near_duplicates import brute as brute_links
from test_near_duplicates import corpus as near_corpus
from test_repeats import WORD
from test_repeats import brute as brute_windows
from test_repeats import corpus as repeat_corpus
from test_warc import ROWS as PAGES
from test_warc import expected as expected_pages

from hashsample.llm.queries import QUERIES

LONG = " ".join(f"long{i % 5003}x{i % 7}" for i in range(60_000))


def documents(rows):
    """Rows (id, text) with clashing extra columns; a null and an empty text, repeated rows and a very long one are among them."""
    return [(i, t, "en", None if (i or 0) % 11 == 5 else f"s{(i or 0) % 4}", len(t or ""), "x", 3, "y") for i, t in rows]


SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, node string, places int, component string"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = tmp_path_factory.mktemp("small")
    items, docs = data()
    seen, rows = set(), []
    for i, t in [(i, t) for i, t in near_corpus() if i is not None] + [(10_000 + i, t) for i, t in repeat_corpus() if i is not None] + [(20_000 + i, t) for i, t in docs if i is not None] + [(30_000, LONG), (30_001, LONG + " end"), (30_002, None), (30_003, "")]:
        rows += [(i, t)] * (1 if i not in seen else 0)
        seen.add(i)
    r = np.random.default_rng(6)
    v = r.standard_normal((300, 64))
    v[100:150] = v[:50] + 0.1 * r.standard_normal((50, 64))
    v[200:220] = v[7]
    write = lambda name, data, schema: spark.createDataFrame(data, schema).repartition(3).write.parquet(f"{path}/{name}.parquet")
    write("documents", documents(rows), SCHEMA)
    write("benchmark", items, "item_id long, text string")
    write("pages", [(i, u, PAGE if i == 7 else h) for i, u, h in PAGES], "page_id long, url string, html string")
    write("embeddings", [(i, x.tolist(), 1) for i, x in enumerate(v)] + [(900, None, 1), (901, [0.0] * 64, 2)], "vec_id long, embedding array<float>, label int")
    write("labels", [(i, int(i % 5 > 0), int(i % 7 == 0)) for i, _ in rows[::2]], "doc_id long, quality int, toxic int")
    return str(path), rows, items, v


def run(spark, folder, name):
    return QUERIES[name](spark, folder[0]).collect()


def test_op1(spark, folder):
    got = sorted((r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, r.base_score, r.score) for r in run(spark, folder, "op1_language_model"))
    want = brute_scores(folder[1])
    assert [g[:5] for g in got] == [w[:5] for w in want]
    assert all(g[5:] == pytest.approx(w[5:], rel=1e-9) for g, w in zip(got, want))


def test_op2(spark, folder):
    want = brute_links(folder[1], 3, 85)
    assert {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in run(spark, folder, "op2_near_duplicates")} == {i: (n, c, i == c) for i, (n, c) in want.items()}


def test_op3(spark, folder):
    rows = [(i, WORD.findall((t or "").encode())) for i, t in folder[1]]
    gone = dict(brute_windows(rows, 50, tuple))
    want = {i: (len(w), len(gone[i]), hashlib.sha256(b" ".join(x for k, x in enumerate(w) if k not in gone[i])).hexdigest()) for i, w in rows}
    assert {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in run(spark, folder, "op3_substrings")} == want


def test_op4(spark, folder):
    rows = [(i, u, PAGE if i == 7 else h) for i, u, h in PAGES]
    got = sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in run(spark, folder, "op4_warc")), key=str)
    assert got == expected_pages(rows)


def test_op6(spark, folder):
    v = folder[3].astype(np.float32).astype(float)
    c = v @ v.T / np.linalg.norm(v, axis=1) / np.linalg.norm(v, axis=1)[:, None]
    np.fill_diagonal(c, 0)
    link = c >= 0.9
    root = np.arange(len(v))
    for _ in range(len(v)):
        root = np.minimum(root, np.where(link, root, len(v)).min(1))
    want = {i: (int(link[i].sum()), int(root[i]), bool(root[i] == i)) for i in range(len(v))} | {900: (0, 900, True), 901: (0, 901, True)}
    assert {r.vec_id: (r.n_links, r.component_id, r.kept) for r in run(spark, folder, "op6_embeddings")} == want


def test_op7(spark, folder):
    got = {r.page_id: r for r in run(spark, folder, "op7_html_text") if r.page_id is not None}
    assert got[7].text.startswith("The head") and got[7].n_chars == len(got[7].text) and len(got) == len({i for i, _, _ in PAGES if i is not None})
    assert all(r.n_chars == len(r.text) for r in got.values()) and all(got[i].text == "" for i, _, h in PAGES if i not in (None, 7) and not h)


def test_op8(spark, folder):
    import duckdb

    from hashsample.llm.mixing import ORACLE

    got = sorted((r.doc_id, r["size"], r.source_size, r.target, r.taken) for r in run(spark, folder, "op8_mixing"))
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{folder[0]}/documents.parquet/*.parquet'")
    assert got == sorted(con.sql(ORACLE).fetchall())
    assert sum(r[4] for r in got) == sum(r[1] for r in got)


def test_op9(spark, folder):
    rows = [(i, (t or "").encode()) for i, t in folder[1]]
    gone = dict(brute_windows(rows, 50, bytes))
    spans = lambda g: sum(k - 1 not in g for k in g)
    want = {i: (len(b), len(gone[i]), spans(gone[i]), hashlib.sha256(bytes(x for k, x in enumerate(b) if k not in gone[i])).hexdigest()) for i, b in rows}
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in run(spark, folder, "op9_suffixes")} == want


def test_op10(spark, folder):
    want = {i: (n, hit, len(names), hashlib.sha256(",".join(names).encode()).hexdigest(), hit > 0) for i, n, hit, names in brute_hits(folder[2], folder[1])}
    assert {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in run(spark, folder, "op10_decontaminate")} == want


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_empty_tables(spark, tmp_path, name):
    for table, schema in (("documents", SCHEMA), ("benchmark", "item_id long, text string"), ("pages", "page_id long, url string, html string"), ("embeddings", "vec_id long, embedding array<float>, label int"), ("labels", "doc_id long, quality int, toxic int")):
        spark.createDataFrame([], schema).write.parquet(f"{tmp_path}/{table}.parquet")
    assert QUERIES[name](spark, str(tmp_path)).count() == 0


STAGE_SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, starts string, ends int, places string, cut_id long, score double, log_importance string, part string, labelled_id int, gone_id long, node long, bin int"


def stage_rows():
    r = random.Random(11)
    fresh = lambda n: " ".join(f"w{r.randint(0, 900)}" for _ in range(n))
    shared, near = fresh(40), fresh(120)
    texts = [fresh(r.randint(1, 80)) for _ in range(60)] + [shared + " " + fresh(30) for _ in range(5)] + [near, near + " w1", near, near.upper()] + [None, "", "  ", LONG]
    rows = [(i, t) for i, t in enumerate(texts)] + [(None, near), (None, None), (3, texts[3]), (3, texts[3])]
    return [(i, t, None if (i or 0) % 9 == 4 else "en", None if (i or 0) % 6 == 5 else f"s{(i or 0) % 3}", None if t is None else len(t), "a", 1, "b", 2, 0.5, "c", "d", 7, 8, 9, 3) for i, t in rows]


@pytest.mark.parametrize("number", range(5))
def test_stages_take_any_rows(spark, folder, number):
    """Nulls in every column, empty and very long texts, ties, repeated rows, clashing names, and empty tables."""
    import corpus_pipeline as p

    rows = stage_rows()
    docs = spark.createDataFrame(rows, STAGE_SCHEMA).repartition(3)
    name, stage = p.STAGES[number]
    found = stage(spark, docs, folder[0])
    got = found.collect()
    assert stage(spark, docs.limit(0), folder[0]).count() == 0
    if number == 4:
        assert len(got) == len(rows) and sum(x.taken for x in got) == sum(x["size"] for x in got)
        return
    assert [(f.name, f.dataType) for f in found.schema] == [(f.name, f.dataType) for f in docs.schema]
    ids = sorted(-1 if x.doc_id is None else x.doc_id for x in got)
    every = sorted(-1 if x[0] is None else x[0] for x in rows)
    if number == 0:
        assert {tuple(x) for x in got} <= set(rows)
        return
    if number == 1:
        near = {i: c for i, (_, c) in brute_links([(i, t) for i, t, *_ in rows], 5, 80).items()}
        assert ids == sorted(-1 if x[0] is None else x[0] for x in rows if x[0] is None or near[x[0]] == x[0])
    elif number == 2:
        assert ids == every
        before = {(x[0], x[1]) for x in rows}
        assert {x.doc_id for x in got if (x.doc_id, x.text) not in before} >= {61, 62, 63, 64}
        assert all(x.n_chars == (None if x.text is None else len(x.text)) for x in got)
    elif number == 3:
        assert ids == every or set(ids) < set(every)
    assert {None, "", "  "} <= {x.text for x in got}


def test_each_stage_keeps_null_columns(spark, folder):
    import corpus_pipeline as p

    docs = spark.createDataFrame([(None,) * 16, (1,) + (None,) * 15], STAGE_SCHEMA)
    for _, stage in p.STAGES:
        assert stage(spark, docs, folder[0]).count() == 2


def test_op5(spark, folder):
    """Importance, keys and choice against a form without hashing or vectors."""
    import math

    from hashsample.llm.quality import BUCKETS, COMMONER, FOLDS, SHARE, STRONG, SURE, accepted, best_cut, fit

    r = random.Random(4)
    common = [f"w{i}" for i in range(12)]
    docs, labels = [], []
    for i in range(400):
        words = r.choices(common, k=r.randint(5, 40))
        kind = "toxic" if i % 6 == 0 else "junk" if i % 7 == 0 else "good"
        words += {"toxic": ["scum"] * 2, "junk": ["zz", "zz", "zz"], "good": []}[kind]
        r.shuffle(words)
        docs.append((i, " ".join(words)))
        if i % 3:
            labels.append((i, int(kind != "junk"), int(kind == "toxic")))
    docs += [(1000, None), (1001, "")]
    d, lab = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    fold = {x.doc_id: x.f for x in lab.selectExpr("doc_id", f"pmod(xxhash64(doc_id, 3), {FOLDS}) AS f").collect()}
    def grams_of(text):
        w = (text or "").lower().split()
        return [(x,) for x in w] + list(zip(w, w[1:]))

    grams = {i: grams_of(t) for i, t in docs}
    good = {i: q == 1 and x == 0 for i, q, x in labels}

    def counted(ids):
        out = ({}, {})
        for i in ids:
            for side, gs in zip(out, (grams[i], set(grams[i]))):
                for g in gs:
                    side[g] = side.get(g, 0) + 1
        return out

    raw = counted(grams)

    def weights(of):
        t, u = counted([i for i in of if good[i]]), counted([i for i in of if not good[i]])
        strong, rest = {}, {}
        for g in raw[0]:
            p = [(raw[k][g] + 0.5) / (sum(raw[k].values()) + 0.5 * BUCKETS) for k in (0, 1)]
            mean = [max(1, sum(t[k].values())) * p[k] for k in (0, 1)]
            ratio = [math.log((t[k].get(g, 0) + 0.5) / (mean[k] + 0.5)) for k in (0, 1)]
            sure = [abs(t[k].get(g, 0) - mean[k]) > SURE * math.sqrt(mean[k] + 1) for k in (0, 1)]
            if len(g) == 1 and sure[1] and ratio[1] < -math.log(STRONG) and u[1].get(g, 0) > COMMONER * max(1, sum(u[1].values())) * p[1]:
                strong[g] = ratio[1]
            elif sure[0]:
                rest[g] = ratio[0]
        off = max(0.0, SHARE * sum(t[0].get(g, 0) * x for g, x in rest.items()) / max(1, sum(t[0].values())))
        return strong, {g: rest.get(g, 0) - off for g in raw[0]}

    score = lambda i, w: sum(w[0].get(g, 0) for g in set(grams[i])) + min(0.0, sum(w[1].get(g, 0) for g in grams[i]))
    by_fold = [weights([i for i in good if fold[i] != f]) for f in range(FOLDS)]
    cut = best_cut(np.array([score(i, by_fold[fold[i]]) for i in good]), np.array(list(good.values())))
    w = weights(list(good))
    want = {i: score(i, w) for i, _ in docs}
    noise = {i: -math.log(-math.log((int(hashlib.md5(f"17|{i}".encode()).hexdigest()[:15], 16) + 0.5) / (1 << 60))) for i in want}
    k = sum(x >= cut for x in want.values())
    least = sorted((want[i] + noise[i] for i in want), reverse=True)[k - 1]
    got = {x.doc_id: x for x in accepted(d, fit(d, lab)).collect()}
    for i in want:
        assert got[i].log_importance == pytest.approx(want[i], rel=1e-6, abs=1e-9) and got[i].selection_key == pytest.approx(want[i] + noise[i], rel=1e-6, abs=1e-9)
    assert {i for i in want if got[i].accepted} == {i for i in want if want[i] + noise[i] >= least - 1e-12}
