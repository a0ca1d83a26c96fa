"""Worked values, invariants and brute force for the sampling engine."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from hashsample.families import bin_argmax, oph
from hashsample.families.srp import SRP, accumulators, signs, updated
from hashsample.functions import theory
from hashsample.functions.draws import u60
from hashsample.functions.vectors import require_columns, require_dense, to_long
from hashsample.operators import sampling
from hashsample.operators.index import LshIndex, build_entries, bucket_moves, reindex
from hashsample.operators.retention import numbered, retain, slots, write_cost
from hashsample.operators.search import exact_topk, rerank
from hashsample.plans import network
from hashsample.plans.schedule import Rehash, rehash_schedule
from hashsample.streaming.buckets import draw60


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def vectors(spark):
    r = np.random.default_rng(1)
    return spark.createDataFrame([(i, r.standard_normal(64).tolist()) for i in range(120)] + [(900, [0.0] * 64)], "id long, vec array<double>")


FAMILY = SRP(64, 4, 6, 11)


def test_draws(spark):
    assert spark.sql("select 'a' x").select(F.conv(F.substring(F.md5("x"), 1, 15), 16, 10).cast("long")).first()[0] == 57446577476672362
    assert spark.range(5).select(u60(3, F.col("id"), F.lit(7))).collect()[2][0] == draw60(3, 2, 7)


def test_kernel_equals_rows(spark, vectors):
    a, b = rows(FAMILY.dense_codes(vectors).select("id", "table_id", "code")), rows(FAMILY.codes(to_long(vectors, "id", "vec")).select("id", "table_id", "code"))
    assert a == b and len(a) == 120 * 6  # the zero vector has no code
    assert rows(FAMILY.dense_codes(vectors.repartition(16)).select("id", "table_id", "code")) == a
    assert FAMILY.coef(spark).groupBy("h").count().select("count").distinct().first()[0] == 21


def test_collisions_follow_the_angle(spark):
    r = np.random.default_rng(2)
    x = r.standard_normal((40, 64))
    y = 0.8 * x + 0.6 * r.standard_normal((40, 64))
    family = SRP(64, 1, 200, 5, 1.0)
    d = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(np.concatenate([x, y]))], "id long, vec array<double>")
    code = {(a, t): c for a, t, c in rows(family.dense_codes(d).select("id", "table_id", "code"))}
    cos = (x * y).sum(1) / np.linalg.norm(x, axis=1) / np.linalg.norm(y, axis=1)
    same = np.array([[code[i, t] == code[i + 40, t] for t in range(200)] for i in range(40)])
    p = 1 - np.arccos(cos) / math.pi
    assert abs(same.mean() - p.mean()) < 4 * math.sqrt((p * (1 - p)).mean() / same.size) * 3  # directions are shared by all pairs


def test_laws(spark):
    at = lambda c: spark.range(1).select(c).first()[0]
    law = lambda p, m: at(theory.prob_threshold(F.lit(p), F.lit(1), 10, F.lit(m)))
    assert law(0.8, 9) == pytest.approx(0.3758, abs=1e-4) and law(0.84, 9) == pytest.approx(0.5080, abs=1e-4)
    assert law(0.15, 1) == pytest.approx(0.8031, abs=1e-4) and law(0.3, 1) == pytest.approx(at(theory.prob_union(F.lit(0.3), F.lit(1), F.lit(10))))
    assert law(0.37, 0) == pytest.approx(1)
    assert at(theory.prob_vanilla_printed(F.lit(0.8), F.lit(1), F.lit(10), F.lit(5))) == pytest.approx(0.000105, abs=1e-6)
    assert at(theory.prob_vanilla_probed(F.lit(0.8), F.lit(1), F.lit(5))) == pytest.approx(0.99968)


def test_schedule(spark):
    assert [round(r.due_at, 1) for r in rehash_schedule(spark, 50, 0.1, 6).orderBy("t").collect()] == [50, 105.3, 166.3, 233.8, 308.4, 390.8]
    assert [round(r.due_at, 1) for r in rehash_schedule(spark, 50, 0.5, 6).orderBy("t").collect()] == [50, 132.4, 268.4, 492.4, 861.9, 1471.0]
    rule = Rehash(50, 0.1)
    assert [i for i in range(1, 400) if rule.due(i)] == [r.fire_iter for r in rehash_schedule(spark, 50, 0.1, 6).orderBy("t").collect()]


def loop(items, cap, policy, seed, t, code):
    slot = {}
    for i, item in enumerate(items, 1):
        s = (i - 1) % cap if policy == "fifo" else i - 1 if i <= cap else draw60(seed, t, code, i) % i
        if s < cap:
            slot[s] = item
    return slot


@pytest.mark.parametrize("policy", ["reservoir", "fifo"])
@pytest.mark.parametrize("n", [0, 1, 15, 16, 17, 300])
def test_retention_equals_the_loop(spark, policy, n):
    e = numbered(spark.createDataFrame([(2, 5, i * 3) for i in range(n)], "table_id long, code long, item_id long"))
    got = {s: i for _, _, s, i in rows(retain(e, 16, policy, 7).select("table_id", "code", "slot", "item_id"))}
    assert got == loop([i * 3 for i in range(n)], 16, policy, 7, 2, 5)
    assert retain(e, 16, "priority", 7).count() == min(n, 16) and retain(e, 16, "all").count() == n
    c = write_cost(e, 16, 7).first()
    assert c.reservoir_writes <= c.fifo_writes == n and (n != 300 or 40 < c.reservoir_writes < 100)
    assert slots(e, 16, "fifo", 7).where("slot is null").count() == 0


@pytest.fixture(scope="module")
def probed(spark, vectors):
    q = FAMILY.dense_codes(vectors.where("id < 30")).withColumnRenamed("id", "query_id").checkpoint()
    e = build_entries(FAMILY.dense_codes(vectors)).checkpoint()
    return q, e, sampling.probe(q, e).checkpoint()


def test_nesting(probed):
    q, e, p = probed
    s = lambda df: set(rows(df.select("query_id", "item_id")))
    union = s(sampling.candidates(p))
    thresholds = [s(sampling.sample_hard_threshold(p, m)) for m in range(1, 8)]
    assert thresholds[0] == union and all(a >= b for a, b in zip(thresholds, thresholds[1:])) and not thresholds[6]
    assert thresholds[5] == s(sampling.candidates(p, "intersection", 6))
    assert s(sampling.sample_vanilla(p, q, 10**6)) == union == s(sampling.sample_top_frequency(p, 10**6))
    assert not s(sampling.sample_vanilla(p, q, 0))
    sizes = [len(s(sampling.sample_vanilla(p, q, b))) for b in (1, 5, 20)]
    assert sizes == sorted(sizes)
    for b in (1, 7, 40):
        assert rows(sampling.sample_vanilla_staged(e, q, b)) == rows(sampling.sample_vanilla(p, q, b))
    trimmed = sampling.sample_vanilla(p, q, 7, overflow="trim").groupBy("query_id").count().collect()
    assert max(r["count"] for r in trimmed) <= 7


def test_vanilla_equals_the_loop(probed):
    q, _, p = probed
    bucket = {}
    for a, t, i in rows(p.select("query_id", "table_id", "item_id")):
        bucket.setdefault((a, t), []).append(i)
    got = {}
    for a, i, _ in rows(sampling.sample_vanilla(p, q, 9, 3)):
        got.setdefault(a, set()).add(i)
    for a in range(30):
        found = set()
        for t in sorted(range(6), key=lambda t: (draw60(3, a, t), t)):
            found |= set(bucket.get((a, t), []))
            if len(found) >= 9:
                break
        assert got.get(a, set()) == found


def test_index_round_trip(spark, vectors, tmp_path):
    index = LshIndex.build(vectors, FAMILY, 8, "fifo")
    index.save(str(tmp_path))
    again = LshIndex.load(spark, str(tmp_path))
    assert rows(again.probe(vectors)) == rows(index.probe(vectors)) and again.family == FAMILY and again.cap == 8


def test_incremental_equals_full(spark, vectors):
    c = FAMILY.coef(spark)
    old = to_long(vectors, "id", "vec")
    changed = vectors.select("id", F.transform("vec", lambda x, i: F.when((i < 5) & (F.col("id") % 2 == 0), -x * 3).otherwise(x)).alias("vec"))
    new = to_long(changed, "id", "vec")
    deltas = old.join(new.select("id", "idx", F.col("q").alias("q2")), ["id", "idx"]).where("q <> q2").select("id", "idx", (F.col("q2") - F.col("q")).alias("dq"))
    a, b = rows(signs(updated(accumulators(old, c), deltas, c))), rows(signs(accumulators(new, c)))
    assert a == b
    before, after = FAMILY.dense_codes(vectors), FAMILY.dense_codes(changed)
    moves = bucket_moves(before, after)
    assert moves.where("item_id % 2 = 1").count() == 0 and moves.count() > 0
    assert rows(reindex(build_entries(before), moves).select("item_id", "table_id", "code")) == rows(build_entries(after).select("item_id", "table_id", "code"))


def test_bins(spark, vectors):
    long = to_long(vectors.where("id < 900"), "id", "vec")
    layout = bin_argmax.permutation_bins(spark, 64, 8, 24, 11)
    got = {(i, h): v for i, h, v in rows(bin_argmax.bin_codes(long, layout))}
    assert layout.select("p").distinct().count() == 3 and bin_argmax.permutation_bins(spark, 64, 8, 24, 11, "full_perm").count() == 24 * 8
    place = {}
    for r in layout.collect():
        place.setdefault(r.h, {})[r.off] = r.idx
    vec = dict(rows(vectors))
    for (i, h), v in list(got.items())[:200]:
        values = [math.floor(vec[i][place[h][o]] * 2**20) for o in range(8)]
        assert v == values.index(max(values))
    assert len(got) == 120 * 24  # no zeros: nothing to fill
    assert rows(bin_argmax.densify_rotate(bin_argmax.bin_codes(long, layout), 24, 7).select("id", "h", "val")) == [(i, h, v) for (i, h), v in sorted(got.items())]


def test_densify(spark):
    filled = spark.createDataFrame([(1, 3, 5), (1, 7, 2), (2, 0, 1)], "id long, h long, val long")
    rotated = {(i, h): v for i, h, v in rows(bin_argmax.densify_rotate(filled, 10, 9))}
    assert rotated[1, 3] == 5 and rotated[1, 2] == 15 and rotated[1, 0] == 35 and rotated[1, 8] == 5 + 50 and rotated[2, 1] == 91 and len(rotated) == 20
    probed = {(i, h): v for i, h, v in rows(bin_argmax.densify_probe(filled, 10, 23))}
    assert probed[1, 3] == 5 and set(probed.values()) <= {5, 2, 1} and len(probed) == 20


def test_sets(spark):
    r = random.Random(3)
    base = set(r.sample(range(4096), 300))
    sets = {1: base, 2: set(base), 3: set(list(base)[:240]) | set(r.sample(range(4096), 60)), 4: set(r.sample(range(4096), 300))}
    d = spark.createDataFrame([(i, x) for i, s in sets.items() for x in s], "id long, idx long")
    code = {}
    for i, h, v in rows(oph.oph_codes(d, 4096, 64, 11)):
        code.setdefault(i, {})[h] = v
    agree = lambda a, b: sum(code[a][h] == code[b][h] for h in range(64)) / 64
    j = lambda a, b: len(sets[a] & sets[b]) / len(sets[a] | sets[b])
    assert agree(1, 2) == 1 and abs(agree(1, 3) - j(1, 3)) < 0.2 and agree(1, 4) < 0.2


@pytest.mark.parametrize("by", ["value", "magnitude"])
def test_topk(spark, by):
    r = random.Random(1)
    data = [(i, x, float(r.randint(-4, 4))) for i in range(20) for x in range(r.randint(1, 30))]
    d = spark.createDataFrame(data, "id long, idx long, val double")
    want = sorted((i, x) for i in range(20) for x, _ in sorted(((x, v) for k, x, v in data if k == i), key=lambda t: (-(abs(t[1]) if by == "magnitude" else t[1]), t[0]))[:7])
    for engine in ("rank", "sort", "arrow"):
        assert rows(oph.topk_threshold(d, 7, by, engine)) == want


def test_search(spark, vectors):
    v = vectors.where("id < 900")
    exact = exact_topk(v.where("id < 10"), v, 5)
    m = np.array([r.vec for r in v.orderBy("id").collect()])
    c = np.round(m[:10] @ m.T / np.linalg.norm(m[:10], axis=1)[:, None] / np.linalg.norm(m, axis=1), 4)
    want = sorted((q, int(i)) for q in range(10) for i in np.lexsort((np.arange(120), -c[q]))[:5])
    assert [r[:2] for r in rows(exact.select("query_id", "item_id"))] == want
    every = v.where("id < 10").select(F.col("id").alias("query_id")).crossJoin(v.select(F.col("id").alias("item_id")))
    assert rows(rerank(every, v, v, 5).select("query_id", "item_id")) == want
    assert rows(exact_topk(v.where("id < 10"), v, 5, block_rows=3).select("query_id", "item_id")) == want


def test_rejects(spark, vectors):
    with pytest.raises(ValueError):
        require_columns(vectors, "nope")
    with pytest.raises(Exception, match="array of 3"):
        require_dense(spark.createDataFrame([(None,)], "vec array<double>"), 3).collect()
    with pytest.raises(ValueError):
        retain(vectors, 3, "unknown")
    assert FAMILY.dense_codes(vectors.limit(0)).count() == 0


def test_full_network_equals_numpy(spark):
    """All neurons active: relational forward and gradient against a dense computation, and finite differences."""
    r = np.random.default_rng(4)
    sizes = [5, 4, 3]
    w = network.init_weights(spark, sizes, 3)
    dense = [np.zeros((sizes[k + 1], sizes[k] + 1)) for k in range(2)]
    for row in w.collect():
        dense[row.layer - 1][row.neuron, row.idx] = row.w  # -1 is the last column
    x = r.standard_normal((6, 5))
    y = r.integers(0, 3, 6)
    inputs = spark.createDataFrame([(i, k, float(x[i, k])) for i in range(6) for k in range(5)], "sample long, idx long, val double")
    labels = spark.createDataFrame([(i, int(y[i])) for i in range(6)], "sample long, label long")
    every = lambda n: spark.range(6).select(F.col("id").alias("sample"), F.explode(F.sequence(F.lit(0), F.lit(n - 1)).cast("array<long>")).alias("neuron"))
    z1 = network.forward(inputs, every(4), w, 1)
    h = network.rectified(z1)
    z2 = network.forward(h, every(3), w, 2)
    d2 = network.output_delta(network.softmax(z2), labels)
    d1 = network.input_delta(d2, w, 2, z1)
    g = network.gradient(d2, h, 2, 6).unionByName(network.gradient(d1, inputs, 1, 6))
    got = {(a, b, c): v for a, b, c, v in rows(g)}

    class Cfg(network.TrainConfig):
        pass

    cfg = Cfg(sizes, strategy="all", include_labels=False)
    loss, grads, _, _ = network.sparse_step(dense, None, cfg, x, [np.array([k]) for k in y], np.arange(6), 0)
    for l in range(2):
        for n, v in grads[l].items():
            for k in range(sizes[l] + 1):
                assert got.get((l + 1, n, k if k < sizes[l] else -1), 0.0) == pytest.approx(v[k] / 6, abs=1e-9)
    keep = dense[0][1, 2]
    total = lambda: network.sparse_step(dense, None, cfg, x, [np.array([k]) for k in y], np.arange(6), 0)[0]
    dense[0][1, 2] = keep + 1e-6
    up = total()
    dense[0][1, 2] = keep - 1e-6
    down = total()
    assert (up - down) / 2e-6 == pytest.approx(grads[0].get(1, np.zeros(6))[2], abs=1e-4)
    after = {(a, b, c): v for a, b, c, v in rows(network.apply_sgd(w, g.where("neuron = 1"), 0.5))}
    before = {(a, b, c): v for a, b, c, v in rows(w)}
    assert all(after[k] == before[k] for k in before if k[1] != 1)


def test_training_learns(spark):
    r = np.random.default_rng(6)
    centre = r.standard_normal((3, 16))
    data = [(i, (centre[i % 3] + 0.3 * r.standard_normal(16)).tolist(), [i % 3]) for i in range(240)]
    x = spark.createDataFrame(data, "id long, vec array<double>, labels array<long>")
    m = {}
    for s in ("vanilla", "top_frequency", "hard_threshold"):
        cfg = network.TrainConfig([16, 24, 3], strategy=s, steps=12, batch=80, beta=12, n0=3, K=1)  # one-bit codes, so that few classes meet their rivals
        m[s] = network.train(x, cfg)
        assert m[s].losses[-1] < m[s].losses[0] and m[s].rebuilds[0] == 3
        right = network.predict(m[s], x).where(F.col("label") == F.col("id") % 3).count()
        assert right > 200 and max(m[s].active_share) <= 1


def test_pairs_have_no_cap(spark, sf):
    """Pairs are selected by score: all of the exact scan, and no rank in the plans."""
    from hashsample import queries as methods
    from hashsample.operators import search

    rows = [(i, [1.0, i / 100.0]) for i in range(300)] + [(300, [0.0, 0.0])]
    d = spark.createDataFrame(rows, "id long, vec array<double>")
    got = {(r.query_id, r.item_id) for r in search.exact_pairs(d, d, 0.9, block_rows=120, step=50).collect()}
    v = np.array([x for _, x in rows[:-1]])
    s = np.round(v @ v.T / np.outer(np.linalg.norm(v, axis=1), np.linalg.norm(v, axis=1)), 4)
    assert got == set(zip(*(k.tolist() for k in np.nonzero(s >= 0.9))))
    plan = methods.QUERIES["nn_exact_pairs"](spark, sf)._jdf.queryExecution().toString()
    assert "Window" not in plan and "1048576" not in plan


def test_null_vectors_are_errors(spark):
    from hashsample.families.bin_argmax import BinArgmax
    from hashsample.families.srp import SRP

    for bad in (None, [1.0, None, 3.0, 4.0], [1.0, 2.0]):
        d = spark.createDataFrame([(1, [1.0, 2.0, 3.0, 4.0]), (2, bad)], "id long, vec array<double>").coalesce(1)
        for run in (SRP(4, 1, 2).dense_codes, BinArgmax(4, 1, 2, width=2).dense_codes, lambda x: exact_topk(x, x, 1)):
            with pytest.raises(Exception, match="not null"):
                run(d).collect()


def test_kernels_equal_plans(spark):
    """Dense kernels give what the relational plans give, for every family."""
    from hashsample.families.bin_argmax import BinArgmax
    from hashsample.families.oph import OPH
    from hashsample.families.srp import SRP, L2Buckets
    from hashsample.functions.vectors import to_long

    r = np.random.default_rng(8)
    v = [(i, x.tolist()) for i, x in enumerate(r.standard_normal((40, 16)).round(1))]
    d = spark.createDataFrame(v, "id long, vec array<double>")
    long = to_long(d, "id", "vec")
    as_rows = lambda x: sorted((y.id, y.table_id, y.code) for y in x.collect())
    for f in (SRP(16, 3, 4), BinArgmax(16, 2, 5, width=4), BinArgmax(16, 2, 5, width=4, densify="rotate"), BinArgmax(16, 2, 5, width=4, densify="probe"), BinArgmax(16, 2, 5, width=4, mode="full_perm"), OPH(16, 2, 4, top=5), L2Buckets(16, 2, 3)):
        assert as_rows(f.dense_codes(d)) == as_rows(f.codes(long)) and len(as_rows(f.dense_codes(d))) == 40 * f.L


def test_every_family_builds_an_index(spark, tmp_path):
    from hashsample.families.bin_argmax import BinArgmax
    from hashsample.families.oph import OPH
    from hashsample.families.srp import SRP, L2Buckets
    from hashsample.operators.index import LshIndex

    r = np.random.default_rng(9)
    x = r.standard_normal((60, 16))
    d = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>")
    other = spark.createDataFrame([(i, (-v if i < 10 else v).tolist()) for i, v in enumerate(x) if i != 20] + [(100, x[3].tolist())], "id long, vec array<double>")
    found = lambda index, q: {(p.query_id, p.item_id) for p in index.probe(q).collect()}
    for k, f in enumerate((SRP(16, 3, 4), BinArgmax(16, 2, 4, width=4), OPH(16, 2, 4, top=5), L2Buckets(16, 2, 3))):
        index = LshIndex.build(d, f, 100, "all")
        assert {(i, i) for i in range(60)} <= found(index, d)
        index.save(f"{tmp_path}/{k}")
        assert found(LshIndex.load(spark, f"{tmp_path}/{k}"), d) == found(index, d)
        assert found(index.update(d, other), d) == found(LshIndex.build(other, f, 100, "all"), d)
        assert found(LshIndex.build(d.where("id < 30"), f, 100, "all").insert(d.where("id >= 30")), d) == found(index, d)


def test_collision_laws(spark):
    """Shares of equal elementary codes follow each family's law."""
    from hashsample.families.bin_argmax import BinArgmax, bin_argmax_agreement
    from hashsample.families.oph import bin_minima, densify_rotate
    from hashsample.families.srp import L2Buckets
    from hashsample.functions.vectors import to_long

    r = np.random.default_rng(10)
    a = r.standard_normal(32)
    b = a + 0.7 * r.standard_normal(32)
    long = to_long(spark.createDataFrame([(0, a.tolist()), (1, b.tolist())], "id long, vec array<double>"), "id", "vec")

    def share(elementary):
        codes = {(x.id, x.h): x.val for x in elementary.collect()}
        return np.mean([codes[0, h] == codes[1, h] for _, h in codes])

    assert share(BinArgmax(32, 1, 2000, width=4, mode="full_perm").elementary(long)) == pytest.approx(bin_argmax_agreement(a, b, 4), abs=0.04)
    step = L2Buckets(32, 1, 2000, r=4.0)
    law = spark.range(1).select(step.collision_prob(F.lit(float(np.linalg.norm(a - b))))).first()[0]
    assert share(step.elementary(long)) == pytest.approx(law, abs=0.05)
    sets = spark.createDataFrame([(0, i) for i in range(0, 600)] + [(1, i) for i in range(200, 800)], "id long, idx long")
    assert share(densify_rotate(bin_minima(sets, 4096, 64, 11), 64, 64)) == pytest.approx(0.5, abs=0.17)


def test_jaccard_rerank(spark):
    q = spark.createDataFrame([(1, [1, 2, 3])], "id long, vec array<long>")
    i = spark.createDataFrame([(5, [1, 2, 3, 4]), (6, [3]), (7, [8])], "id long, vec array<long>")
    cands = spark.createDataFrame([(1, 5), (1, 6), (1, 7)], "query_id long, item_id long")
    assert [(r.item_id, r.score, r["rank"]) for r in rerank(cands, q, i, 2, "jaccard").orderBy("rank").collect()] == [(5, 0.75, 1), (6, 0.3333, 2)]


def test_uniform_control_has_full_sizes(spark):
    from hashsample.operators.sampling import prime_divisors, sample_uniform

    assert prime_divisors(360) == [2, 3, 5] and prime_divisors(97) == [97] and prime_divisors(1) == []
    for total in (1, 2, 12, 60, 97, 210):
        items = spark.range(total).withColumnRenamed("id", "item_id")
        sizes = spark.createDataFrame([(k, n) for k in range(20) for n in [k * total // 19]], "query_id long, n long")
        got = sample_uniform(spark.range(20).withColumnRenamed("id", "query_id"), items, sizes, 3)
        have = {r.query_id: (r.n, r.d) for r in got.groupBy("query_id").agg(F.count("*").alias("n"), F.countDistinct("item_id").alias("d")).collect()}
        assert have == {k: (k * total // 19,) * 2 for k in range(20) if k * total // 19}


@pytest.mark.parametrize("family", ["srp", "bin_argmax"])
@pytest.mark.parametrize("retention", ["fifo", "reservoir"])
def test_tables_of_every_kind(family, retention):
    from hashsample.plans.network import HashTables, TrainConfig

    r = np.random.default_rng(2)
    w = np.concatenate([r.standard_normal((300, 16)), np.zeros((300, 1))], 1)
    t = HashTables(w, TrainConfig([16, 300], K=1, L=3, cap=20, retention=retention, family=family, width=4), 5)
    assert all(len(b) <= 20 and len(set(b.tolist())) == len(b) for bucket in t.buckets for b in bucket.values())
    assert all((t.at[b, k] == code).all() for k, bucket in enumerate(t.buckets) for code, b in bucket.items())
    change = np.zeros((10, 17))
    change[:, :16] = -2 * w[:10, :16]
    w[:10] += change
    t.move(np.arange(10), change, w)
    assert np.allclose(t.held, t.hashed(w[:, :-1])) and t.rebuild() == 10 and t.rebuild() == 0


@pytest.mark.parametrize("strategy", ["vanilla", "top_frequency", "hard_threshold", "union", "all"])
def test_small_models_step_as_sparse_ones(spark, strategy, monkeypatch):
    """A step on masks is the step on active neurons, and a training takes one job a chunk of batches, not a step."""
    r = np.random.default_rng(12)
    cfg = network.TrainConfig([16, 24, 5], strategy=strategy, epochs=2, batch=40, beta=6, n0=2, K=2)
    data = [(i, x.tolist(), [i % 5] if i % 7 else [0, 3]) for i, x in enumerate(r.standard_normal((200, 16)))]
    x = spark.createDataFrame(data, "id long, vec array<double>, labels array<long>")
    jobs = []
    fetch = network.fetched
    monkeypatch.setattr(network, "fetched", lambda *a: jobs.append(1) or fetch(*a))
    one = network.train(x, cfg)
    assert len(jobs) == 2
    monkeypatch.setattr(network, "SMALL", 0)
    two = network.train(x, cfg)
    assert one.rebuilds == two.rebuilds and one.moved == two.moved and len(one.losses) == len(two.losses) >= 10
    for a, b in ((one.losses, two.losses), (one.accuracy, two.accuracy), (one.active_share, two.active_share)):
        assert a == pytest.approx(b, abs=1e-9)
    assert all(np.allclose(a, b, atol=1e-9) for a, b in zip(one.weights, two.weights))
