"""One query for each method, variant, baseline, measure, workload and operator."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .families import bin_argmax, mips, oph
from .families.base import meta_hash
from .families.srp import SRP, L2Buckets, accumulators, coefficients, l2_codes, signs
from .functions import text, theory
from .functions.draws import grid, u60
from .functions.udfs import ProbeSequence, srp_code_udf, vector_mean
from .functions.vectors import cosine, dot, fixed, jaccard, l2, norm, r4, to_long
from .operators import retention, sampling, search
from .operators.index import bucket_moves, build_entries
from .operators.meeting import meet
from .plans import network, workloads as w
from .plans.schedule import rehash_schedule
from .sources.tables import read_table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def long_items(spark, sf):
    return to_long(w.items(spark, sf), "id", "vec")


# hash families

@query
def h_srp_dense(spark, sf):
    c = coefficients(spark, w.D, w.K * w.L, w.SEED, 1.0)
    return meta_hash(signs(accumulators(long_items(spark, sf), c)), w.K, 2)


@query
def h_srp_sparse(spark, sf):
    return w.FAMILY.codes(long_items(spark, sf))


@query
def h_srp_kernel(spark, sf):
    """By matrix products; the same as h_srp_sparse."""
    return w.FAMILY.dense_codes(w.items(spark, sf))


@query
def h_srp_bernoulli(spark, sf):
    c = coefficients(spark, w.D, w.K * w.L, w.SEED, 1 / 3, "bernoulli")
    return meta_hash(signs(accumulators(long_items(spark, sf), c)), w.K, 2)


@query
def h_srp_opcount(spark, sf):
    """Sign additions of each projection over the non-zero components of all items."""
    live = F.broadcast(long_items(spark, sf).where("q <> 0").groupBy("idx").agg(F.count("*").alias("n")))
    ops = lambda c, density: c.join(live, "idx").groupBy("h").agg(F.sum("n").alias("ops")).withColumn("density", F.lit(density))
    return ops(coefficients(spark, w.D, w.K * w.L, w.SEED, 1.0), "dense").unionByName(ops(w.FAMILY.coef(spark), "third"))


@query
def h_meta_codes(spark, sf):
    """The long way round: listed digits, where one number cannot hold them."""
    e = bin_argmax.bin_codes(long_items(spark, sf), bin_argmax.permutation_bins(spark, w.D, w.WIDTH, w.K * w.L, w.SEED))
    return meta_hash(e, 30, 8)


@query
def h_perm_bins(spark, sf):
    """Places of components in permuted bins, and what all items have there."""
    total = long_items(spark, sf).groupBy("idx").agg(F.sum("q").alias("total"))
    return bin_argmax.permutation_bins(spark, w.D, w.WIDTH, w.K * w.L, w.SEED).join(F.broadcast(total), "idx")


@query
def h_binmax_shared(spark, sf):
    return meta_hash(bin_argmax.bin_codes(long_items(spark, sf), bin_argmax.permutation_bins(spark, w.D, w.WIDTH, w.K * w.L, w.SEED)), w.K, w.WIDTH)


@query
def h_binmax_full(spark, sf):
    return meta_hash(bin_argmax.bin_codes(long_items(spark, sf), bin_argmax.permutation_bins(spark, w.D, w.WIDTH, w.K * w.L, w.SEED, "full_perm")), w.K, w.WIDTH)


def sparse_bins(spark, sf):
    d = w.sparse_documents(spark, sf).withColumn("q", fixed(F.col("val")))
    return bin_argmax.bin_codes(d, bin_argmax.permutation_bins(spark, w.DIMS, 64, 60, w.SEED))


@query
def h_dbinmax(spark, sf):
    return bin_argmax.densified_codes(sparse_bins(spark, sf), w.K, w.L, 64)


@query
def h_densify_probe(spark, sf):
    return bin_argmax.densify_probe(sparse_bins(spark, sf), 60, 23)


@query
def h_densify_rotate(spark, sf):
    return bin_argmax.densify_rotate(sparse_bins(spark, sf), 60, 63)


@query
def h_sparse_degeneracy(spark, sf):
    """Share of documents on the commonest code, per bin: plain argmax calls empty bins 0, the densified one fills them."""
    full = bin_argmax.every_bin(sparse_bins(spark, sf), 60)
    plain = full.select("id", "h", F.coalesce("val", F.lit(0)).alias("val")).withColumn("family", F.lit("plain"))
    dense = bin_argmax.densify_rotate(sparse_bins(spark, sf), 60, None).withColumn("family", F.lit("densified"))
    n = plain.unionByName(dense).groupBy("family", "h", "val").agg(F.count("*").alias("n"))
    return n.groupBy("family", "h").agg(F.max("n").alias("commonest"), F.count("*").alias("codes"))


@query
def h_oph(spark, sf):
    return oph.oph_codes(w.sparse_documents(spark, sf), w.DIMS, 64, w.SEED)


@query
def h_topk_threshold(spark, sf):
    return oph.topk_threshold(long_items(spark, sf), 16)


@query
def h_topk_sort(spark, sf):
    return oph.topk_threshold(long_items(spark, sf), 16, engine="sort")


@query
def h_topk_magnitude(spark, sf):
    return oph.topk_threshold(long_items(spark, sf), 16, by="magnitude", engine="arrow")


@query
def h_mips_transform(spark, sf):
    top = mips.largest_norm(w.scaled_items(spark, sf))
    one = mips.map_items(w.scaled_items(spark, sf), "norm_completion", top).select("id", F.lit("completion").alias("scheme"), F.explode(F.slice("vec", 65, 1)).alias("v"))
    two = mips.map_items(w.scaled_items(spark, sf), "norm_powers", top).select("id", F.lit("powers").alias("scheme"), F.explode(F.slice("vec", 65, 3)).alias("v"))
    return one.unionByName(two).select("id", "scheme", r4(F.col("v")).alias("v"))


@query
def h_l2_codes(spark, sf):
    return l2_codes(long_items(spark, sf), coefficients(spark, w.D, w.K * w.L, w.SEED, 1.0), w.K * w.L, 29, 2.5)


def likeness(spark, sf):
    """(id, s, label, c): cosine of every planted query with its target."""
    e = read_table(spark, sf, "embeddings", ["vec_id", "embedding", "label"]).select("vec_id", "label", F.col("embedding").cast("array<double>").alias("vec"))
    q = e.select("*", F.explode(F.array(*[F.struct(F.lit(n).alias("n"), F.lit(s).alias("s")) for n, s in w.PLANTS])).alias("p"))
    flip = F.transform("vec", lambda x, i: F.when(i < F.col("p.s"), -x).otherwise(x))
    return q.select((F.col("vec_id") * 4 + F.col("p.n")).alias("id"), F.col("p.s").alias("s"), "label", cosine(flip, F.col("vec")).alias("c")).where("c is not null")


def chances(spark, sf):
    """(id, s, p): the chance that a sign of a planted query is that of its target."""
    return likeness(spark, sf).select("id", "s", theory.srp_collision(F.col("c")).alias("p"))


def points(spark, sf, name, values):
    """Every chance beside every value of a parameter."""
    return chances(spark, sf).select("*", F.explode(F.array(*[F.lit(v).cast("long") for v in values])).alias(name))


@query
def th_srp_collision(spark, sf):
    return chances(spark, sf).select("id", "s", r4(F.col("p")).alias("p"))


# index

@query
def ix_entries(spark, sf):
    return w.entries(spark, sf)


@query
def ix_bucket_stats(spark, sf):
    return retention.bucket_stats(w.entries(spark, sf), w.CAP)


def arrivals(spark, sf):
    """Small tables of K=3, so that buckets overflow."""
    return retention.numbered(build_entries(SRP(w.D, 3, w.L, w.SEED).dense_codes(w.items(spark, sf))))


@query
def ix_reservoir(spark, sf):
    return retention.retain(arrivals(spark, sf), w.CAP, "reservoir", 7)


@query
def ix_fifo(spark, sf):
    return retention.retain(arrivals(spark, sf), w.CAP, "fifo", 7)


@query
def ix_priority(spark, sf):
    return retention.retain(arrivals(spark, sf), w.CAP, "priority", 7)


@query
def ix_write_cost(spark, sf):
    return retention.write_cost(arrivals(spark, sf), w.CAP, 7)


@query
def up_schedule(spark, sf):
    return rehash_schedule(spark, 50, 0.1, 20)


@query
def up_schedule_flat(spark, sf):
    return rehash_schedule(spark, 50, 0.0, 20).withColumn("plan", F.lit("constant")).unionByName(rehash_schedule(spark, 1, 0.0, 20).withColumn("plan", F.lit("every step")))


def flipped(spark, sf, n):
    """Items with their first n components negated."""
    return w.items(spark, sf).select("id", F.transform("vec", lambda x, i: F.when(i < n, -x).otherwise(x)).alias("vec"))


@query
def up_incremental(spark, sf):
    """Sums stored beside the codes, four changed components added."""
    stored = w.FAMILY.dense_sums(w.items(spark, sf)).checkpoint()
    delta = lambda x: F.struct(F.lit(x).cast("long").alias("idx"), (fixed(-F.get("vec", F.lit(x))) - fixed(F.get("vec", F.lit(x)))).alias("dq"))
    changes = w.items(spark, sf).select("id", F.explode(F.array(*map(delta, range(4)))).alias("c")).select("id", "c.*")
    return w.FAMILY.updated_codes(stored, changes)


@query
def up_full_recompute(spark, sf):
    return w.FAMILY.dense_codes(flipped(spark, sf, 4))


@query
def up_bucket_moves(spark, sf):
    return bucket_moves(w.FAMILY.dense_codes(w.items(spark, sf)), w.FAMILY.dense_codes(flipped(spark, sf, 1)))


# probing, sampling and search

@query
def pr_probe(spark, sf):
    return w.probes(spark, sf)


@query
def pr_union(spark, sf):
    m = w.meeting(spark, sf)
    return m.union() if m else sampling.candidates(w.probes(spark, sf))


@query
def pr_intersection(spark, sf):
    m = w.meeting(spark, sf)
    return m.candidates(w.L) if m else sampling.candidates(w.probes(spark, sf), "intersection", w.L)


@query
def pr_vanilla(spark, sf):
    m = w.meeting(spark, sf)
    return m.vanilla(w.BETA) if m else sampling.sample_vanilla(w.probes(spark, sf), w.query_codes(spark, sf), w.BETA)


@query
def pr_vanilla_trim(spark, sf):
    m = w.meeting(spark, sf)
    return m.vanilla(w.BETA, overflow="trim") if m else sampling.sample_vanilla(w.probes(spark, sf), w.query_codes(spark, sf), w.BETA, overflow="trim")


@query
def pr_vanilla_staged(spark, sf):
    return sampling.sample_vanilla_staged(w.entries(spark, sf), w.query_codes(spark, sf), w.BETA)


@query
def pr_single_bucket(spark, sf):
    m = w.meeting(spark, sf)
    if m:
        return m.first_bucket()
    q = w.query_codes(spark, sf)
    return sampling.first_ranks(w.probes(spark, sf), sampling.table_order(q, 3)).where("first_rank = 1").select("query_id", "item_id")


@query
def pr_topfreq(spark, sf):
    m = w.meeting(spark, sf)
    return m.top_frequency(w.BETA) if m else sampling.sample_top_frequency(w.probes(spark, sf), w.BETA)


@query
def pr_threshold(spark, sf):
    m = w.meeting(spark, sf)
    return m.hard_threshold(w.MIN_FREQ) if m else sampling.sample_hard_threshold(w.probes(spark, sf), w.MIN_FREQ)


@query
def pr_freq_hist(spark, sf):
    m = w.meeting(spark, sf)
    return m.frequency_profile() if m else sampling.frequency_profile(w.probes(spark, sf))


@query
def pr_cost(spark, sf):
    m = w.meeting(spark, sf)
    if m:
        return m.cost(w.BETA, 3)
    p, q = w.probes(spark, sf), w.query_codes(spark, sf)
    return sampling.probe_cost(p, sampling.sample_vanilla(p, q, w.BETA), q, w.BETA, 3)


@query
def pr_uniform_control(spark, sf):
    m = w.meeting(spark, sf)
    sizes = m.vanilla_sizes(w.BETA) if m else QUERIES["pr_vanilla"](spark, sf).groupBy("query_id").agg(F.count("*").alias("n"))
    return sampling.sample_uniform(w.planted(spark, sf).select(F.col("id").alias("query_id")), w.items(spark, sf).select(F.col("id").alias("item_id")), sizes, 19)


@query
def pr_mips(spark, sf):
    """Frequent candidates under the completed map: hashes of 65 components by signs."""
    top = mips.largest_norm(w.scaled_items(spark, sf))
    f = SRP(w.D + 1, w.K, w.L, w.SEED)
    e = build_entries(f.dense_codes(mips.map_items(w.scaled_items(spark, sf), "norm_completion", top)))
    q = f.dense_codes(mips.map_queries(w.planted(spark, sf).where("s = 0"), "norm_completion")).withColumnRenamed("id", "query_id")
    return sampling.sample_hard_threshold(sampling.probe(q, e), w.MIN_FREQ)


@query
def pr_law_deciles(spark, sf):
    """Selected share by decile of exact similarity: the rate follows the law, not a cut."""
    m = w.meeting(spark, sf, "vec", plain=True)
    if m:
        return m.deciles()
    truth = search.exact_pairs(w.planted(spark, sf).where("s = 0"), w.items(spark, sf))
    tenth = F.least(F.lit(9), F.floor((F.col("score") + 1) * 5)).cast("long")
    got = QUERIES["pr_union"](spark, sf).withColumn("hit", F.lit(1))
    return truth.join(got, ["query_id", "item_id"], "left").groupBy(tenth.alias("tenth")).agg(F.count("*").alias("pairs"), F.count("hit").alias("selected"))


@query
def nn_exact_topk(spark, sf):
    return search.exact_topk(w.planted(spark, sf), w.items(spark, sf), 10)


@query
def nn_lsh_topk(spark, sf):
    m = w.meeting(spark, sf, "vec")
    if m:
        return m.rerank_cosine(10)
    return search.rerank(QUERIES["pr_union"](spark, sf), w.planted(spark, sf), w.items(spark, sf), 10)


@query
def nn_lsh_l2(spark, sf):
    m = w.meeting(spark, sf, "vec")
    if m:
        return m.rerank_l2(3, w.MIN_FREQ)
    return search.rerank(QUERIES["pr_threshold"](spark, sf).select("query_id", "item_id"), w.planted(spark, sf), w.items(spark, sf), 3, "l2")


@query
def nn_recall(spark, sf):
    """Recall of candidates at 10, and of planted targets by flips."""
    m = w.meeting(spark, sf, "vec")
    if m:
        flips = F.element_at(F.array(*[F.lit(s) for _, s in w.PLANTS]), (F.col("query_id") % 4 + 1).cast("int"))
        zero = lambda c: F.coalesce(F.sum(c), F.lit(0)).alias(c)
        hit = m.finds(lambda q: q // 4).groupBy(flips.alias("s")).agg(F.count("*").alias("relevant"), zero("found"))
        return m.recall(10).agg(zero("relevant"), zero("found")).select(F.lit(-1).alias("s"), "relevant", "found").unionByName(hit)
    t = search.recall_at_k(QUERIES["pr_union"](spark, sf), QUERIES["nn_exact_topk"](spark, sf)).select(F.lit(-1).alias("s"), "relevant", "found")
    target = w.planted(spark, sf).select(F.col("id").alias("query_id"), F.col("target_id").alias("item_id"), "s")
    hit = target.join(QUERIES["pr_union"](spark, sf).withColumn("hit", F.lit(1)), ["query_id", "item_id"], "left").groupBy("s").agg(F.count("*").alias("relevant"), F.count("hit").alias("found"))
    return t.unionByName(hit)


@query
def nn_recall_by_tables(spark, sf):
    """Targets found and candidates read with ever more tables, at every number of them."""
    m = w.meeting(spark, sf, family=w.MANY)
    if m:
        return m.by_tables(lambda q: q // 4)
    p = w.probes(spark, sf, w.MANY).withColumn("target", F.floor(F.col("query_id") / 4))
    first = p.groupBy("query_id", "item_id", "target").agg(F.min("table_id").alias("t"))
    new = first.groupBy("t").agg(F.count("*").alias("candidates"), F.sum((F.col("item_id") == F.col("target")).cast("long")).alias("found"))
    return sampling.running_totals(new, w.MANY.L)


@query
def nn_exact_pairs(spark, sf):
    """All pairs of like items, by a threshold on the exact scan."""
    i = w.items(spark, sf)
    return search.exact_pairs(i, i, 0.4).where("query_id < item_id")


# laws and costs

@query
def th_union_curve(spark, sf):
    return points(spark, sf, "K", (1, 2, 4, 6)).select("id", F.col("K").cast("int").alias("K"), r4(theory.prob_union(F.col("p"), F.col("K"), F.lit(10))).alias("pr"))


@query
def th_vanilla_curve(spark, sf):
    p, tau = F.col("p"), F.col("tau")
    return points(spark, sf, "tau", range(1, 11)).select("id", "tau", r4(theory.prob_vanilla_printed(p, F.lit(1), F.lit(10), tau)).alias("printed"), r4(theory.prob_vanilla_probed(p, F.lit(1), tau)).alias("probed"))


@query
def th_threshold_curve(spark, sf):
    return points(spark, sf, "m", range(1, 11)).select("id", "m", r4(theory.prob_threshold(F.col("p"), F.lit(1), 10, F.col("m"))).alias("pr"))


@query
def th_rho(spark, sf):
    """Exponents and sizes for the items of each label: likely pairs are those with 4 flips, unlikely ones with 16."""
    mean = lambda s: F.avg(F.when(F.col("s") == s, F.col("c")))
    g = likeness(spark, sf).groupBy("label").agg(F.count_if(F.col("s") == 0).alias("n"), theory.srp_collision(mean(4)).alias("p1"), theory.srp_collision(mean(16)).alias("p2")).where("n > 1")
    n, rho = F.col("n").cast("double"), theory.exponent(F.col("p1"), F.col("p2"))
    return g.select("label", "n", r4(rho).alias("rho"), r4(F.log10(F.pow(n, rho) * F.log(n))).alias("log_time"), r4(F.log10(F.pow(n, 1 + rho))).alias("log_space"), theory.suggested_k(n, F.col("p2")).cast("long").alias("k"), theory.suggested_tables(n, F.col("p1"), F.col("p2")).cast("long").alias("tables"))


@query
def th_fpfn(spark, sf):
    """Good pairs missed (at most 4 flips) and bad ones kept (16 flips), on average, by threshold."""
    law = theory.prob_threshold(F.col("p"), F.lit(1), 10, F.col("m"))
    k = points(spark, sf, "m", range(1, 11)).withColumn("law", law)
    return k.groupBy("m").agg(r4(F.avg(F.when(F.col("s") <= 4, 1 - F.col("law")))).alias("missed_good"), r4(F.avg(F.when(F.col("s") == 16, F.col("law")))).alias("kept_bad"))


@query
def th_hash_costs(spark, sf):
    """Counted work of each family, over the given collections."""
    n = w.items(spark, sf).agg(F.count("*").alias("n"))
    nnz = w.sparse_documents(spark, sf).agg(F.count("*").alias("nnz"), F.countDistinct("id").alias("docs"))
    kl = w.K * w.L
    x = n.crossJoin(nnz)  # two rows of one
    cost = lambda name, c: F.struct(F.lit(name).alias("item"), c.cast("long").alias("ops"))
    nn, d = F.col("n"), w.D
    rows = F.array(
        cost("srp dense", nn * kl * d), cost("srp third", nn * kl * (d // 3)), cost("bin-argmax full space", F.lit(kl * d)), cost("bin-argmax shared space", F.lit(-(-kl // (d // w.WIDTH)) * d)), cost("bin-argmax time", nn * kl * w.WIDTH),
        cost("densified bin-argmax", F.col("nnz") * -(-60 // (w.DIMS // 64))), cost("dense bin-argmax on sparse", F.col("docs") * 60 * 64), cost("incremental srp, 4 changed", nn * kl * 4), cost("entries", nn * w.L),
    )
    return x.select(F.explode(rows).alias("r")).select("r.item", "r.ops")


# network

SIZES, BATCH = [64, 32, 20], 64
NET_K, NET_L = 4, 6


def net_weights(spark):
    return network.init_weights(spark, SIZES, 31)


def net_family(layer):
    return SRP(SIZES[layer - 1], NET_K, NET_L, 40 + layer)


def net_samples(spark, sf):
    return read_table(spark, sf, "documents", ["doc_id"]).select(F.col("doc_id").alias("sample"))


def net_inputs(spark, sf):
    """Hashed counts, scaled, of all documents."""
    return w.sparse_documents(spark, sf, 64).select(F.col("id").alias("sample"), "idx", (F.col("val") / 16).alias("val"))


def net_labels(spark, sf):
    d = read_table(spark, sf, "documents", ["doc_id", "source"])
    return d.select(F.col("doc_id").alias("sample"), F.regexp_extract("source", r"(\d+)", 1).cast("long").alias("label"))


def net_active_layer(spark, sf, layer, inputs):
    f = net_family(layer)
    return network.active_set(inputs, network.layer_index(net_weights(spark), layer, f), f, "vanilla", 8, 2, 3)


def net_state(spark, sf):
    """Activations of one sampled pass over all documents, the batch of a full step."""
    x, wt = net_inputs(spark, sf), net_weights(spark)
    y = net_labels(spark, sf).join(x.select("sample").distinct(), "sample")
    x, y = x.checkpoint(), y.checkpoint()
    z1 = network.forward(x, net_active_layer(spark, sf, 1, x), wt, 1).checkpoint()
    h = network.rectified(z1)
    a2 = net_active_layer(spark, sf, 2, h).unionByName(y.select("sample", F.col("label").alias("neuron"))).distinct()
    z2 = network.forward(h, a2, wt, 2).checkpoint()
    return x, y, z1, h, z2, wt


def part_ids(spark, sf):
    return w.spread(read_table(spark, sf, "part", ["p_partkey"]).select(F.col("p_partkey").alias("neuron")))


@query
def net_init(spark, sf):
    """A neuron a part in the last layer."""
    return network.init_weights(spark, SIZES, 31, part_ids(spark, sf)).select("layer", "neuron", "idx", r4(F.col("w")).alias("w"))


@query
def net_batch(spark, sf):
    return network.batches(net_samples(spark, sf), BATCH, 37)


@query
def net_layer_index(spark, sf):
    """A neuron a part in the last layer; its long rows would be exchanged, so it is hashed by vectors."""
    wide = build_entries(net_family(2).dense_codes(network.init_vectors(part_ids(spark, sf), 2, SIZES[1], 31)))
    return network.layer_index(net_weights(spark), 1, net_family(1)).withColumn("layer", F.lit(1)).unionByName(wide.withColumn("layer", F.lit(2)))


@query
def net_active(spark, sf):
    return net_active_layer(spark, sf, 1, net_inputs(spark, sf))


@query
def net_forward(spark, sf):
    _, _, z1, _, z2, _ = net_state(spark, sf)
    return z1.withColumn("layer", F.lit(1)).unionByName(z2.withColumn("layer", F.lit(2))).select("layer", "sample", "neuron", r4(F.col("z")).alias("z"))


@query
def net_forward_full(spark, sf):
    """All neurons of the first layer: what sampling saves."""
    z = network.forward_all(net_inputs(spark, sf), network.dense_weights(net_weights(spark), SIZES[:2]))
    return z.select("sample", F.posexplode("z").alias("neuron", "z")).select("sample", F.col("neuron").cast("long").alias("neuron"), r4(F.col("z")).alias("z"))


@query
def net_softmax(spark, sf):
    p = network.softmax(net_state(spark, sf)[4])
    return p.select("sample", "neuron", r4(F.col("p")).alias("p"))


def net_gradients(spark, sf):
    x, y, z1, h, z2, wt = net_state(spark, sf)
    d2 = network.output_delta(network.softmax(z2), y).checkpoint()
    d1 = network.input_delta(d2, wt, 2, z1)
    size = x.select("sample").distinct().count()
    return network.gradient(d2, h, 2, size).unionByName(network.gradient(d1, x, 1, size)).checkpoint(), wt


@query
def net_grad(spark, sf):
    g, _ = net_gradients(spark, sf)
    return g.select("layer", "neuron", "idx", r4(F.col("g")).alias("g")).where("g <> 0")


@query
def net_step(spark, sf):
    g, wt = net_gradients(spark, sf)
    return network.apply_sgd(wt, g, 0.5).select("layer", "neuron", "idx", r4(F.col("w")).alias("w"))


@query
def net_active_fraction(spark, sf):
    _, _, z1, _, z2, _ = net_state(spark, sf)
    n = z1.withColumn("layer", F.lit(1)).unionByName(z2.withColumn("layer", F.lit(2)))
    return n.groupBy("layer").agg(F.count("*").alias("active"), F.countDistinct("neuron").alias("neurons_used"))


@query
def net_predict(spark, sf):
    """Best class of each document after one full step, by all neurons."""
    g, wt = net_gradients(spark, sf)
    after = network.apply_sgd(wt, g, 0.5)
    z = network.forward_all(net_inputs(spark, sf), network.dense_weights(after, SIZES))
    score = z.select("sample", F.transform("z", r4).alias("s"))
    return score.select("sample", (F.array_position("s", F.array_max("s")) - 1).alias("label"), F.array_max("s").alias("score"))


def trace(spark, sf, strategy, label="lang", epochs=2, x=None):
    x = w.training_table(spark, sf, label).checkpoint() if x is None else x
    classes = (x.agg(F.max(F.col("labels")[0])).first()[0] or 0) + 1
    # few classes: one-bit codes, so that rivals are sampled
    cfg = network.TrainConfig([64, 32, max(2, int(classes))], strategy=strategy, epochs=epochs, batch=256, beta=16, rate=1.0, K=1)
    m = network.train(x, cfg)
    return spark.createDataFrame([(label, strategy, i, float(a), float(b), float(c)) for i, (a, b, c) in enumerate(zip(m.losses, m.accuracy, m.active_share))], "label string, strategy string, step int, loss double, accuracy double, active_share double")


@query
def net_train(spark, sf):
    return trace(spark, sf, "vanilla")


@query
def net_rehash(spark, sf):
    cfg = network.TrainConfig([64, 32, 4], epochs=3, batch=256, beta=16, n0=2, lam=0.5)
    return spark.createDataFrame([(i,) for i in network.train(w.training_table(spark, sf).checkpoint(), cfg).rebuilds], "rebuilt_at int")


@query
def convergence_trace(spark, sf):
    """By step, for the two strategies that are said to differ little, and for all neurons; classes of language, source and quality."""
    out, vectors = None, w.training_vectors(spark, sf).checkpoint()
    for label in ("lang", "source", "quality"):
        x = w.training_table(spark, sf, label, vectors=vectors).checkpoint()
        for strategy in ("vanilla", "top_frequency", "all"):
            r = trace(spark, sf, strategy, label, x=x)
            out = r if out is None else out.unionByName(r)
    return out


@query
def w7_training(spark, sf):
    """Rebuilds of tables, and neurons whose code had changed by then, as the first interval and its growth vary in training."""
    x, rows = w.training_table(spark, sf).checkpoint(), []
    for n0 in (1, 5):
        for lam in (0.0, 0.1, 0.5):
            m = network.train(x, network.TrainConfig([64, 32, 4], epochs=4, batch=256, beta=16, rate=1.0, K=1, n0=n0, lam=lam))
            rows.append((n0, lam, len(m.losses), len(m.rebuilds), sum(m.moved), m.losses[-1] if m.losses else None))
    return spark.createDataFrame(rows, "n0 int, lam double, steps int, rebuilds int, moved int, last_loss double")


# workloads

@query
def w1_recall_grid(spark, sf):
    """Targets found and candidates, by (K, L) and flips."""
    out = None
    for k, tables in ((4, 10), (6, 10), (6, 20), (8, 30)):
        f = SRP(w.D, k, tables, w.SEED)
        p = sampling.candidates(sampling.probe(w.query_codes(spark, sf, f), w.entries(spark, sf, f)))
        hit = (F.col("item_id") == F.floor(F.col("query_id") / 4)).cast("long")
        r = p.groupBy((F.col("query_id") % 4).alias("plant")).agg(F.count("*").alias("candidates"), F.sum(hit).alias("found")).select(F.lit(k).alias("K"), F.lit(tables).alias("L"), "plant", "candidates", "found")
        out = r if out is None else out.unionByName(r)
    return out


FAMILY_GRID = {"bin_argmax": bin_argmax.BinArgmax(w.D, 2, 10, w.SEED), "densified": bin_argmax.BinArgmax(w.D, 2, 10, w.SEED, densify="rotate"), "set_minima": oph.OPH(w.D, 2, 8, w.SEED), "shifted_steps": L2Buckets(w.D, 4, 10, w.SEED, 0.5)}


@query
def w1_families(spark, sf):
    """Targets found, candidates, and targets that are the best or among the ten best of the candidates, by family and flips."""
    out = None
    plants, items = w.planted(spark, sf).select("id", "vec").checkpoint(), w.items(spark, sf).checkpoint()
    for name, f in FAMILY_GRID.items():
        p = sampling.candidates(sampling.probe(f.dense_codes(plants).withColumnRenamed("id", "query_id"), build_entries(f.dense_codes(items)))).checkpoint()
        best = search.rerank(p, plants, items, 10).select("query_id", "item_id", "rank")
        hit = F.col("item_id") == F.floor(F.col("query_id") / 4)
        r = p.join(best, ["query_id", "item_id"], "left").groupBy((F.col("query_id") % 4).alias("plant")).agg(
            F.count("*").alias("candidates"), F.count_if(hit).alias("found"), F.count_if(hit & (F.col("rank") == 1)).alias("found_at_1"), F.count_if(hit & F.col("rank").isNotNull()).alias("found_at_10"),
        ).select(F.lit(name).alias("family"), "plant", "candidates", "found", "found_at_1", "found_at_10")
        out = r if out is None else out.unionByName(r)
    return out


def neuron_probes(spark, sf):
    f = SRP(w.D, w.K, w.L, w.SEED)
    e = build_entries(f.codes(w.part_neurons(spark, sf).withColumn("q", fixed(F.col("val")))))
    q = f.codes(w.baskets(spark, sf).withColumn("q", fixed(F.col("val")))).withColumnRenamed("id", "query_id")
    return e, q


@query
def w3_strategies(spark, sf):
    """Selected pairs of the three strategies over part neurons and baskets, by beta."""
    e, q = neuron_probes(spark, sf)
    e, q = e.checkpoint(), q.checkpoint()
    p = sampling.probe(q, e)
    out = sampling.sample_hard_threshold(p, w.MIN_FREQ).agg(F.count("*").alias("selected")).select(F.lit("hard_threshold").alias("strategy"), F.lit(0).alias("beta"), "selected")
    for beta in (10, 100, 1000):
        for name, s in (("vanilla", sampling.sample_vanilla(p, q, beta)), ("top_frequency", sampling.sample_top_frequency(p, beta))):
            out = out.unionByName(s.agg(F.count("*").alias("selected")).select(F.lit(name).alias("strategy"), F.lit(beta).alias("beta"), "selected"))
    return out


@query
def w4_insertion(spark, sf):
    """Slot writes and kept ids of all part neurons, by policy and cap: all caps in one aggregation over buckets."""
    e, _ = neuron_probes(spark, sf)
    capped = retention.numbered(e).withColumn("cap", F.explode(F.array(*map(F.lit, (8, 32, 128)))))
    per = retention.slots(capped, F.col("cap"), "reservoir", 7).groupBy("cap", "table_id", "code").agg(F.count("*").alias("n"), F.count("slot").alias("written"))
    total = per.groupBy("cap").agg(F.sum(F.least("n", "cap")).alias("kept"), F.sum("written").alias("reservoir"), F.sum("n").alias("fifo"))
    return total.select("cap", "kept", F.explode(F.array(*[F.struct(F.lit(p).alias("policy"), F.col(p).alias("writes")) for p in ("reservoir", "fifo")])).alias("x")).select("x.policy", "cap", "kept", "x.writes")


@query
def w2_threshold_points(spark, sf):
    """Pairs by the collision chance of one sign, and how many of them every threshold selects: the points of the threshold law."""
    one = SRP(w.D, 1, 10, w.SEED)
    p = sampling.frequencies(sampling.probe(w.query_codes(spark, sf, one), w.entries(spark, sf, one)))
    s = search.exact_pairs(w.planted(spark, sf), w.items(spark, sf)).join(p, ["query_id", "item_id"], "left")
    law = F.least(F.lit(19), F.floor((1 - F.acos("score") / F.pi()) * 20)).cast("long")
    counted = s.groupBy(law.alias("twentieth")).agg(F.count("*").alias("pairs"), *[F.count_if(F.col("freq") >= m).alias(f"selected_{m}") for m in (1, 3, 5, 7, 9)])
    return counted


@query
def w3_work(spark, sf):
    """Rows that each strategy reads and sorts to select, by the number wanted: the counted form of its running time."""
    e, q = neuron_probes(spark, sf)
    e, q = e.checkpoint(), q.checkpoint()
    p = sampling.probe(q, e)
    first = sampling.first_ranks(p, sampling.table_order(q, 3)).checkpoint()
    sizes = p.join(sampling.table_order(q, 3), ["query_id", "table_id"]).groupBy("query_id", "rank").agg(F.count("*").alias("bucket"))
    found = sampling.frequencies(p).groupBy("query_id").agg(F.count("*").alias("n"), F.sum("freq").alias("rows")).checkpoint()
    total = found.agg(F.sum("rows").alias("rows"), F.sum("n").alias("n"), F.sum(F.floor(F.col("n") * F.log(F.col("n")))).alias("compared"))
    out = total.select(F.lit("hard_threshold").alias("strategy"), F.lit(0).alias("beta"), F.col("rows").alias("rows_read"), F.lit(0).cast("long").alias("compared"))
    for beta in (10, 100, 1000, 10_000):
        read = sizes.join(sampling.stopping_rank(first, beta), "query_id", "left").where("tau is null or rank <= tau").agg(F.coalesce(F.sum("bucket"), F.lit(0)).alias("rows_read"))
        out = out.unionByName(read.select(F.lit("vanilla").alias("strategy"), F.lit(beta).alias("beta"), "rows_read", F.lit(0).cast("long").alias("compared")))
        out = out.unionByName(total.select(F.lit("top_frequency").alias("strategy"), F.lit(beta).alias("beta"), F.col("rows").alias("rows_read"), F.col("compared").cast("long").alias("compared")))
    return out


@query
def w5_wide_classes(spark, sf):
    """Training towards an output neuron a part: vectors of baskets without the customer's last part, which is the label."""
    last = w.purchases(spark, sf).groupBy("custkey").agg(F.max_by("partkey", F.struct("orderkey", "line")).alias("label"))
    from .functions.vectors import to_dense

    x = to_dense(w.baskets(spark, sf, hold_out=True), w.D).join(last, F.col("id") == F.col("custkey")).select("id", "vec", F.array(F.col("label")).alias("labels"))
    classes = (last.agg(F.max("label")).first()[0] or 0) + 1
    cfg = network.TrainConfig([w.D, 64, int(classes)], epochs=1, batch=256, beta=128, cap=w.CAP, K=6, L=10, rate=2.0)
    m = network.train(x, cfg)
    return spark.createDataFrame([(i, float(a), float(b)) for i, (a, b) in enumerate(zip(m.losses, m.active_share))], "step int, loss double, active_share double")


@query
def w7_staleness(spark, sf):
    """Neurons whose code changes when ever more components move."""
    base = w.FAMILY.dense_codes(w.items(spark, sf))
    out = None
    for n in (1, 4, 16, 64):
        m = bucket_moves(base, w.FAMILY.dense_codes(flipped(spark, sf, n)))
        r = m.agg(F.count("*").alias("moves"), F.countDistinct("item_id").alias("items")).select(F.lit(n).alias("changed"), "moves", "items")
        out = r if out is None else out.unionByName(r)
    return out


@query
def w8_update_work(spark, sf):
    """Sign additions of incremental and full hashing, by changed components."""
    c = w.FAMILY.coef(spark)
    n = w.items(spark, sf).count()
    per = c.select("h", "idx", F.explode(F.array(*map(F.lit, (1, 4, 16, 64)))).alias("changed"))
    return per.groupBy("changed").agg((F.sum((F.col("idx") < F.col("changed")).cast("long")) * n).alias("incremental"), (F.count("*") * n).alias("full"))


@query
def w9_set_families(spark, sf):
    """Pairs of documents that agree in most set codes."""
    c = oph.oph_codes(w.sparse_documents(spark, sf), w.DIMS, 64, w.SEED)
    bands = meta_hash(c, 8, 128)
    pairs = bands.alias("a").join(bands.alias("b"), ["table_id", "code"]).where("a.id < b.id").groupBy(F.col("a.id").alias("a"), F.col("b.id").alias("b")).agg(F.count("*").alias("bands"))
    return pairs


@query
def w9_exact_jaccard(spark, sf):
    """The same pairs' exact similarity of hashed token sets."""
    p = QUERIES["w9_set_families"](spark, sf).select("a", "b")
    s = w.sparse_documents(spark, sf).select("id", "idx")
    n = s.groupBy("id").agg(F.count("*").alias("n"))
    both = p.join(s.withColumnRenamed("id", "a"), "a").join(s.withColumnRenamed("id", "b"), ["b", "idx"]).groupBy("a", "b").agg(F.count("*").alias("both"))
    j = both.join(n.select(F.col("id").alias("a"), F.col("n").alias("na")), "a").join(n.select(F.col("id").alias("b"), F.col("n").alias("nb")), "b")
    return j.select("a", "b", r4(F.col("both") / (F.col("na") + F.col("nb") - F.col("both"))).alias("jaccard"))


JACCARD = 0.5


def _like_documents(spark, sf):
    """(a, b): all pairs of documents whose hashed token sets are at least half alike, through the tokens that any such pair must share."""
    s = w.sparse_documents(spark, sf).select("id", "idx").checkpoint()
    n = s.groupBy("id").agg(F.count("*").alias("n"))
    often = s.groupBy("idx").agg(F.count("*").alias("df"))
    # sets in order of rarity: like sets share one of the first n - ceil(n / 2) + 1
    order = Window.partitionBy("id").orderBy("df", "idx")
    first = s.join(often, "idx").join(n, "id").withColumn("place", F.row_number().over(order)).where(F.col("place") <= F.col("n") - F.ceil(F.col("n") * JACCARD) + 1).select("id", "idx", "n")
    a, b = first.select(F.col("id").alias("a"), "idx", F.col("n").alias("na")), first.select(F.col("id").alias("b"), "idx", F.col("n").alias("nb"))
    pairs = a.join(b, "idx").where((F.col("a") < F.col("b")) & (F.col("na") >= F.col("nb") * JACCARD) & (F.col("nb") >= F.col("na") * JACCARD)).select("a", "b", "na", "nb").distinct()
    both = pairs.join(s.withColumnRenamed("id", "a"), "a").join(s.withColumnRenamed("id", "b"), ["b", "idx"]).groupBy("a", "b", "na", "nb").agg(F.count("*").alias("both"))
    return both.where(F.col("both") >= (F.col("na") + F.col("nb") - F.col("both")) * JACCARD).select("a", "b")


@query
def w9_recall(spark, sf):
    """Of all pairs of documents that are at least half alike, how many the bands of each sparse family find, and how many pairs it reads."""
    truth = _like_documents(spark, sf).checkpoint()
    sparse = w.sparse_documents(spark, sf).checkpoint()
    families = {
        "set_minima": meta_hash(oph.oph_codes(sparse, w.DIMS, 64, w.SEED), 8, 128),
        "densified_argmax": bin_argmax.BinArgmax(w.DIMS, 6, 10, w.SEED, 64, densify="rotate").codes(sparse.withColumn("q", fixed(F.col("val")))),
        "plain_argmax": meta_hash(bin_argmax.every_bin(bin_argmax.BinArgmax(w.DIMS, 6, 10, w.SEED, 64).elementary(sparse.withColumn("q", fixed(F.col("val")))), 60).select("id", "h", F.coalesce("val", F.lit(0)).cast("long").alias("val")), 6, 64),
    }
    out = None
    for name, codes in families.items():
        codes = codes.checkpoint()
        pairs = codes.alias("x").join(codes.alias("y"), ["table_id", "code"]).where("x.id < y.id").select(F.col("x.id").alias("a"), F.col("y.id").alias("b")).distinct()
        r = pairs.join(truth.withColumn("like", F.lit(1)), ["a", "b"], "left").agg(F.count("*").alias("pairs"), F.count("like").alias("found")).crossJoin(truth.agg(F.count("*").alias("like")))  # one row each
        r = r.select(F.lit(name).alias("family"), "pairs", "found", "like")
        out = r if out is None else out.unionByName(r)
    return out


@query
def w9_benchmark_overlap(spark, sf):
    """(doc_id, bench_id, bands): documents and benchmark items whose token sets agree in bands of minima."""
    bench = text.hashed_counts(read_table(spark, sf, "benchmark"), "item_id", text.tokens(F.col("text")), w.DIMS, 5)
    codes = lambda s: oph.OPH(w.DIMS, 2, 32, w.SEED).set_codes(s.select("id", "idx"))
    d, b = codes(w.sparse_documents(spark, sf)), codes(bench)
    return d.withColumnRenamed("id", "doc_id").join(b.withColumnRenamed("id", "bench_id"), ["table_id", "code"]).groupBy("doc_id", "bench_id").agg(F.count("*").alias("bands"))


@query
def w10_mips_bias(spark, sf):
    """Mean inner product of selected pairs."""
    q = w.planted(spark, sf).where("s = 0").select(F.col("id").alias("query_id"), F.col("vec").alias("q"))
    i = w.scaled_items(spark, sf).select(F.col("id").alias("item_id"), F.col("vec").alias("v"))
    s = QUERIES["pr_mips"](spark, sf).join(q, "query_id").join(i, "item_id")
    return s.agg(F.count("*").alias("pairs"), (F.round(F.avg(dot(F.col("q"), F.col("v"))), 3) + 0.0).alias("mean_selected"))


@query
def w10_strategies(spark, sf):
    """Pairs and mean inner product by map and strategy, over all queries, beside the mean of all pairs."""
    items, plants = w.scaled_items(spark, sf).checkpoint(), w.planted(spark, sf).select("id", "vec").checkpoint()
    # the mean over all pairs is the product of the sums
    total = lambda t: t.select(F.posexplode("vec").alias("i", "x")).groupBy("i").agg(F.sum("x").alias("x"))
    n = items.agg(F.count("*").alias("n")).crossJoin(plants.agg(F.count("*").alias("m")))  # one row each
    every = total(items).join(total(plants).withColumnRenamed("x", "y"), "i").agg(F.sum(F.col("x") * F.col("y")).alias("s")).crossJoin(n)
    out = every.select(F.lit("all").alias("scheme"), F.lit("all").alias("strategy"), (F.col("n") * F.col("m")).alias("pairs"), r4(F.col("s") / F.col("n") / F.col("m")).alias("mean"))
    top = mips.largest_norm(w.scaled_items(spark, sf))
    for scheme, extra in (("norm_completion", 1), ("norm_powers", 3)):
        f = SRP(w.D + extra, w.K, w.L, w.SEED)
        m = meet(f, w.spread(mips.map_queries(plants.withColumn("raw", F.col("vec")), scheme)), mips.map_items(items.withColumn("raw", F.col("vec")), scheme, top), "raw")
        if m:
            r = m.mean_products(w.BETA, w.MIN_FREQ)
            out = out.unionByName(r.select(F.lit(scheme).alias("scheme"), "strategy", "pairs", (F.round(F.try_divide("total", "pairs"), 3) + 0.0).alias("mean")))
            continue
        e = build_entries(f.dense_codes(mips.map_items(items, scheme, top))).checkpoint()
        q = f.dense_codes(mips.map_queries(plants, scheme)).withColumnRenamed("id", "query_id").checkpoint()
        p = sampling.probe(q, e)
        for name, s in (("vanilla", sampling.sample_vanilla(p, q, w.BETA)), ("top_frequency", sampling.sample_top_frequency(p, w.BETA)), ("hard_threshold", sampling.sample_hard_threshold(p, w.MIN_FREQ))):
            scored = search.scored(s.select("query_id", "item_id"), plants, items, "dot")
            r = scored.agg(F.count("*").alias("pairs"), (F.round(F.avg("score"), 3) + 0.0).alias("mean")).select(F.lit(scheme).alias("scheme"), F.lit(name).alias("strategy"), "pairs", "mean")
            out = out.unionByName(r)
    return out


@query
def w11_arrivals(spark, sf):
    """User-day vectors into capped buckets, in order of arrival."""
    v = w.user_days(spark, sf)
    key = (F.col("user_id") * 1000 + F.datediff("day", F.lit("2024-01-01"))).cast("long")
    long = v.select(key.alias("id"), "idx", "val", fixed(F.col("val")).alias("q"))
    e = build_entries(SRP(w.D, 3, w.L, w.SEED).codes(long))
    by_day = Window.partitionBy("table_id", "code").orderBy(F.col("item_id") % 1000, "item_id")
    return retention.retain(e.withColumn("arrival", F.row_number().over(by_day).cast("long")), w.CAP, "fifo", 7)


@query
def w12_pages_and_turns(spark, sf):
    """Set codes of page texts and of dialogue turns: equal code lists."""
    pages = text.hashed_counts(read_table(spark, sf, "pages").withColumn("t", text.html_text(F.col("html"))), "page_id", text.tokens(F.col("t")), w.DIMS, 5)
    turns = text.hashed_counts(read_table(spark, sf, "conversations").withColumn("id", F.col("conv_id") * 1000 + F.col("turn")), "id", text.tokens(F.col("text")), w.DIMS, 5)
    out = None
    for name, s in (("pages", pages), ("turns", turns)):
        m = oph.bin_minima(s, w.DIMS, 64, w.SEED).groupBy("id").agg(F.count("*").alias("full_bins"), F.sum(F.col("val") * (F.col("h") + 1)).alias("checksum"))
        r = m.select(F.lit(name).alias("kind"), "id", "full_bins", "checksum")
        out = r if out is None else out.unionByName(r)
    return out


# surrounding operators

@query
def src_scan_counts(spark, sf):
    out = None
    for name in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"):
        r = read_table(spark, sf, name).agg(F.count("*").alias("n")).select(F.lit(name).alias("name"), "n")
        out = r if out is None else out.unionByName(r)
    return out


@query
def rel_filter_project(spark, sf):
    p = read_table(spark, sf, "part", ["p_partkey", "p_brand", "p_size", "p_name"])
    return p.where(F.col("p_size").between(5, 20) & F.col("p_brand").isNotNull() & (F.col("p_name").like("%a%") | F.col("p_size").isin(7, 9))).select("p_partkey", "p_size")


def customers(spark, sf):
    return read_table(spark, sf, "customer", ["c_custkey", "c_nationkey"])


def order_totals(spark, sf):
    return read_table(spark, sf, "orders", ["o_custkey", "o_totalprice"]).groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("n"))


def joined(how):
    def q(spark, sf):
        left, right = customers(spark, sf).where("c_nationkey < 12"), order_totals(spark, sf).where("n % 2 = 0")
        return left.join(right, "c_custkey", how)

    return q


for _how, _kind in (("inner", "inner"), ("left", "left"), ("full", "full"), ("semi", "left_semi"), ("anti", "left_anti")):
    QUERIES[f"rel_join_{_how}"] = joined(_kind)


@query
def rel_range_join(spark, sf):
    """Parts in price bands: an equi-join on the band's bin, then the exact bounds."""
    bins = spark.range(20).select(F.col("id").alias("band"), (F.lit(900.0) + F.col("id") * 60).alias("low"), (F.lit(950.0) + F.col("id") * 60).alias("high"))
    cell = bins.select("*", F.explode(F.sequence(F.floor(F.col("low") / 50), F.floor(F.col("high") / 50))).alias("cell"))
    p = read_table(spark, sf, "part", ["p_partkey", "p_retailprice"]).withColumn("cell", F.floor(F.col("p_retailprice") / 50))
    return p.join(F.broadcast(cell), "cell").where("p_retailprice >= low and p_retailprice < high").groupBy("band").agg(F.count("*").alias("parts"))


@query
def rel_asof_rehash(spark, sf):
    """The last rebuild at or before each of a user's events, which are the iterations: union, then the last known value."""
    e = read_table(spark, sf, "events", ["event_id", "ts", "user_id"])
    n = F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")).cast("long")
    i = e.select("user_id", n.alias("at"), F.lit(None).cast("long").alias("t"), F.lit(1).alias("side"), "event_id")
    s = rehash_schedule(spark, 2, 0.1, 12).select(F.col("fire_iter").alias("at"), "t", F.lit(0).alias("side"), F.lit(None).cast("long").alias("event_id"))
    each = e.select("user_id").distinct().crossJoin(F.broadcast(s))  # a schedule has few rows
    seen = Window.partitionBy("user_id").orderBy("at", "side", "t").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return each.unionByName(i).withColumn("last_t", F.last("t", ignorenulls=True).over(seen)).where("side = 1").select("event_id", F.col("at").alias("iteration"), "last_t")


@query
def rel_interval_join(spark, sf):
    """Pairs of a user's purchases and signups within an hour: binned by the hour, then the exact bounds."""
    e = read_table(spark, sf, "events", ["event_id", "ts", "user_id", "event_type"]).withColumn("s", F.unix_micros(F.col("ts").cast("timestamp")))
    hour = 3_600_000_000
    types = sorted(("click", "purchase"))
    a = e.where(F.col("event_type") == types[0]).select("user_id", F.col("event_id").alias("a"), F.col("s").alias("sa"), F.explode(F.array(*[F.floor(F.col("s") / hour) + k for k in (-1, 0, 1)])).alias("cell"))
    b = e.where(F.col("event_type") == types[1]).select("user_id", F.col("event_id").alias("b"), F.col("s").alias("sb"), F.floor(F.col("s") / hour).alias("cell"))
    return a.join(b, ["user_id", "cell"]).where(F.abs(F.col("sa") - F.col("sb")) <= hour).select("a", "b")


def bucket_sizes(spark, sf):
    return w.entries(spark, sf).groupBy("table_id", "code").agg(F.count("*").alias("n"))


@query
def rel_agg(spark, sf):
    return read_table(spark, sf, "lineitem", ["l_returnflag", "l_linestatus", "l_quantity", "l_orderkey"]).groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("quantity"), F.countDistinct("l_orderkey").alias("orders"))


@query
def rel_distinct(spark, sf):
    return read_table(spark, sf, "part", ["p_brand", "p_type"]).distinct()


@query
def rel_cube(spark, sf):
    return bucket_sizes(spark, sf).cube("table_id", "n").agg(F.count("*").alias("buckets"))


@query
def rel_rollup(spark, sf):
    return bucket_sizes(spark, sf).rollup("table_id", "n").agg(F.count("*").alias("buckets"))


@query
def rel_grouping_sets(spark, sf):
    b = bucket_sizes(spark, sf)
    return b.groupingSets([[F.col("table_id")], [F.col("n")]], "table_id", "n").agg(F.count("*").alias("buckets"))


@query
def rel_win_rank(spark, sf):
    o = Window.partitionBy("p_brand").orderBy(F.col("p_size").desc())
    p = read_table(spark, sf, "part", ["p_partkey", "p_brand", "p_size"])
    t = Window.partitionBy("p_brand").orderBy(F.col("p_size").desc(), "p_partkey")
    return p.select("p_partkey", F.rank().over(o).alias("rk"), F.dense_rank().over(o).alias("drk"), F.row_number().over(t).alias("rn"), F.ntile(4).over(t).alias("quart"))


def daily(spark, sf):
    e = read_table(spark, sf, "events", ["ts", "event_type"])
    return e.groupBy("event_type", F.datediff("ts", F.lit("2024-01-01")).alias("day")).agg(F.count("*").alias("n"))


@query
def rel_win_running(spark, sf):
    o = Window.partitionBy("event_type").orderBy("day").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return daily(spark, sf).select("event_type", "day", F.sum("n").over(o).alias("upto"))


@query
def rel_win_range(spark, sf):
    o = Window.partitionBy("event_type").orderBy("day").rangeBetween(-3, 0)
    return daily(spark, sf).select("event_type", "day", F.sum("n").over(o).alias("near"))


@query
def rel_win_laglead(spark, sf):
    o = Window.partitionBy("event_type").orderBy("day")
    return daily(spark, sf).select("event_type", "day", F.lag("n").over(o).alias("before"), F.lead("n").over(o).alias("after"))


@query
def rel_topk_global(spark, sf):
    return read_table(spark, sf, "orders", ["o_orderkey", "o_totalprice"]).orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(25)


@query
def rel_topk_group(spark, sf):
    o = Window.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey")
    return read_table(spark, sf, "orders", ["o_orderkey", "o_custkey", "o_totalprice"]).withColumn("rn", F.row_number().over(o)).where("rn <= 3").select("o_custkey", "o_orderkey", "rn")


def two_samples(spark, sf):
    p = w.probes(spark, sf)
    return sampling.sample_top_frequency(p, w.BETA).select("query_id", "item_id"), sampling.sample_hard_threshold(p, w.MIN_FREQ).select("query_id", "item_id")


def samples_of_queries(spark, sf, of):
    """A set operation on the two samples of each query; None where they are not in one place."""
    m = w.meeting(spark, sf)
    return m and m.two_samples(w.BETA, w.MIN_FREQ).select("query_id", F.explode(of("often", "enough")).alias("item_id"))


@query
def rel_union(spark, sf):
    met = samples_of_queries(spark, sf, F.array_union)
    if met:
        return met
    a, b = two_samples(spark, sf)
    return a.union(b).distinct()


@query
def rel_intersect(spark, sf):
    met = samples_of_queries(spark, sf, F.array_intersect)
    if met:
        return met
    a, b = two_samples(spark, sf)
    return a.intersect(b)


@query
def rel_except(spark, sf):
    met = samples_of_queries(spark, sf, F.array_except)
    if met:
        return met
    a, b = two_samples(spark, sf)
    return a.exceptAll(b)


@query
def fn_tokens(spark, sf):
    d = read_table(spark, sf, "documents", ["doc_id", "text"])
    return d.select("doc_id", F.explode(text.tokens(F.col("text"))).alias("token")).groupBy("doc_id").agg(F.count("*").alias("n"), F.countDistinct("token").alias("kinds"), F.min("token").alias("first_token"))


@query
def fn_shingles(spark, sf):
    # words are a column of their own: inside the lambda they would be found anew for each shingle
    t = read_table(spark, sf, "documents", ["doc_id", "text"]).select("doc_id", text.tokens(F.col("text")).alias("t"))
    d = t.select("doc_id", F.explode(text.shingles(F.col("t"), 3)).alias("s"))
    return d.groupBy("doc_id").agg(F.countDistinct("s").alias("kinds"), F.min("s").alias("first_shingle"))


@query
def fn_html_text(spark, sf):
    return read_table(spark, sf, "pages", ["page_id", "html"]).select("page_id", F.md5(text.html_text(F.col("html"))).alias("digest"))


@query
def fn_dates(spark, sf):
    o = read_table(spark, sf, "orders", ["o_orderdate"])
    return o.groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n"), F.max(F.datediff("o_orderdate", F.date_trunc("month", "o_orderdate"))).alias("last_day"))


@query
def fn_vector_math(spark, sf):
    q = w.planted(spark, sf).select("id", "target_id", F.col("vec").alias("q"))
    return q.join(w.items(spark, sf).select(F.col("id").alias("target_id"), "vec"), "target_id").select("id", r4(dot(F.col("q"), F.col("vec"))).alias("dot"), r4(norm(F.col("q"))).alias("norm"), r4(cosine(F.col("q"), F.col("vec"))).alias("cos"), r4(l2(F.col("q"), F.col("vec"))).alias("dist"))


@query
def fn_jaccard(spark, sf):
    d = read_table(spark, sf, "documents", ["doc_id", "text"]).select("doc_id", F.array_distinct(text.tokens(F.col("text"))).alias("t"))
    return d.alias("a").join(d.alias("b"), F.col("b.doc_id") == F.col("a.doc_id") + 1).select(F.col("a.doc_id").alias("doc_id"), r4(jaccard(F.col("a.t"), F.col("b.t"))).alias("jaccard"))


@query
def fn_array(spark, sf):
    i = w.items(spark, sf)
    return i.select("id", r4(F.aggregate("vec", F.lit(0.0), lambda a, x: a + x)).alias("total"), r4(F.element_at(F.sort_array("vec", False), 1)).alias("top"), F.size(F.filter("vec", lambda x: x > 0)).alias("positive"))


@query
def fn_map(spark, sf):
    e = read_table(spark, sf, "events", ["user_id", "event_type"]).groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = e.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.size("m").alias("kinds"), F.element_at(F.array_sort(F.map_keys("m")), 1).alias("least"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("n"))


@query
def fn_json(spark, sf):
    k = F.get_json_object("props", "$.k").cast("long")
    return read_table(spark, sf, "events", ["event_type", "props"]).groupBy("event_type").agg(F.sum(k).alias("total"), F.max(k).alias("most"))


@query
def st_tumbling(spark, sf):
    """The batch twin of the streaming windows."""
    e = read_table(spark, sf, "events", ["ts", "event_type"])
    return e.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")


@query
def st_sliding(spark, sf):
    e = read_table(spark, sf, "events", ["ts", "event_type"])
    return e.groupBy(F.window("ts", "1 day", "6 hours"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")


@query
def st_session(spark, sf):
    e = read_table(spark, sf, "events", ["ts", "user_id"])
    return e.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n")).select(F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss.SSSSSS").alias("start"), "user_id", "n")


@query
def udf_srp_equals_sql(spark, sf):
    codes = srp_code_udf(w.FAMILY, spark)
    c = w.items(spark, sf).select("id", F.posexplode(codes("vec")).alias("table_id", "code"))
    return c.select("id", F.col("table_id").cast("long").alias("table_id"), "code")


@query
def udaf_vector_mean(spark, sf):
    e = read_table(spark, sf, "embeddings", ["embedding", "label"]).withColumn("vec", F.col("embedding").cast("array<double>"))
    m = e.groupBy("label").agg(vector_mean("vec").alias("m"))
    return m.select("label", F.posexplode("m").alias("idx", "v")).select("label", F.col("idx").cast("long").alias("idx"), r4(F.col("v")).alias("v"))


@query
def udtf_probe_sequence(spark, sf):
    """The bins that each customer's bin asks in turn."""
    spark.udtf.register("probe_sequence", ProbeSequence)
    c = w.spread(read_table(spark, sf, "customer", ["c_custkey"]))
    return spark.sql("SELECT c_custkey AS id, attempt, target FROM {c}, LATERAL probe_sequence(23, CAST(c_custkey % 60 AS INT), 60, 16)", c=c)


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    """Index with first-in-first-out buckets, probed by planted queries, sampled table by table."""
    from .operators.index import LshIndex

    index = LshIndex.build(w.items(spark, sf), w.FAMILY, w.CAP, "fifo")
    q = w.planted(spark, sf)
    return sampling.sample_vanilla(index.probe(q), w.FAMILY.dense_codes(q).withColumnRenamed("id", "query_id"), w.BETA)
