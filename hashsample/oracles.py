"""SQL for DuckDB that states what each query must return, in terms of its definition."""

from __future__ import annotations

import math

ORACLES: dict[str, str] = {}


def u(seed, *parts) -> str:
    """The same 60-bit draw."""
    return "CAST('0x' || substr(md5(concat_ws('|', '%s', %s)), 1, 15) AS BIGINT)" % (seed, ", ".join(f"CAST({p} AS VARCHAR)" for p in parts))


def r4(x: str) -> str:
    return f"(round({x}, 4) + 0.0)"


CTES: dict[str, tuple[tuple[str, ...], str]] = {}


def cte(name: str, text: str, *needs: str) -> str:
    CTES[name] = (needs, text)
    return name


def sql(final: str, *needs: str) -> str:
    order: list[str] = []

    def add(n):
        for m in CTES[n][0]:
            add(m)
        if n not in order:
            order.append(n)

    for n in needs:
        add(n)
    with_ = ",\n".join(f"{n} AS MATERIALIZED ({CTES[n][1]})" for n in order)
    return (f"WITH {with_}\n" if with_ else "") + final


def oracle(name: str, final: str, *needs: str) -> None:
    ORACLES[name] = sql(final, *needs)


SCALE = 1048576
cte("items", f"SELECT vec_id AS id, i AS idx, embedding[i + 1]::DOUBLE AS val, floor(embedding[i + 1]::DOUBLE * {SCALE})::BIGINT AS q FROM embeddings, range(64) t(i)")
cte("plants", "SELECT * FROM (VALUES (0, 0), (1, 4), (2, 8), (3, 16)) p(n, s)")
cte("planted", f"SELECT id * 4 + n AS id, id AS target_id, s, idx, CASE WHEN idx < s THEN -val ELSE val END AS val, floor((CASE WHEN idx < s THEN -val ELSE val END) * {SCALE})::BIGINT AS q FROM items, plants", "items", "plants")
cte("qvec", "SELECT vec_id * 4 + n AS id, vec_id AS target_id, s, list_transform(embedding, lambda x, i: CASE WHEN i <= s THEN -x::DOUBLE ELSE x::DOUBLE END) AS vec FROM embeddings, plants", "plants")
cte("ivec", "SELECT vec_id AS id, list_transform(embedding, lambda x: x::DOUBLE) AS vec FROM embeddings")


def signs(d: int, codes: int, seed: int, dense: bool = False) -> str:
    body = f"SELECT h, idx, 1 - 2 * ({u(seed, 'h', 'idx')} % 2) AS c, row_number() OVER (PARTITION BY h ORDER BY {u(seed + 1, 'h', 'idx')}, idx) AS n FROM range({codes}) a(h), range({d}) b(idx)"
    return f"SELECT h, idx, c FROM ({body})" + ("" if dense else f" WHERE n <= {d // 3}")


def codes(source: str, coef: str, k: int, n: int) -> str:
    """Bit of a projection: its sum is not negative, 0 where nothing meets it."""
    return f"""SELECT g.id, g.h // {k} AS table_id, sum(CASE WHEN coalesce(acc, 0) >= 0 THEN 1 ELSE 0 END * (1 << (g.h % {k})))::BIGINT AS code
FROM (SELECT id, h FROM (SELECT DISTINCT id FROM {source} WHERE q <> 0), range({n}) r(h)) g
LEFT JOIN (SELECT id, h, sum(q * c) AS acc FROM {source} JOIN {coef} USING (idx) GROUP BY ALL) a USING (id, h) GROUP BY ALL"""


cte("coef", signs(64, 60, 11))
cte("coef_dense", signs(64, 60, 11, True))
cte("icodes", codes("items", "coef", 6, 60), "items", "coef")
cte("qcodes", "SELECT id AS query_id, table_id, code FROM (" + codes("planted", "coef", 6, 60) + ")", "planted", "coef")
cte("probes", "SELECT query_id, table_id, i.id AS item_id FROM qcodes q JOIN icodes i USING (table_id, code)", "qcodes", "icodes")
cte("freq", "SELECT query_id, item_id, count(*) AS freq FROM probes GROUP BY ALL", "probes")

oracle("h_srp_dense", codes("items", "coef_dense", 6, 60), "items", "coef_dense")
oracle("h_srp_sparse", "SELECT * FROM icodes", "icodes")
oracle("h_srp_kernel", "SELECT * FROM icodes", "icodes")
cte("coef_some", f"SELECT h, idx, 1 - 2 * ({u(11, 'h', 'idx')} % 2) AS c FROM range(60) a(h), range(64) b(idx) WHERE {u(12, 'h', 'idx')} < {int((1 << 60) / 3)}")
oracle("h_srp_bernoulli", codes("items", "coef_some", 6, 60), "items", "coef_some")
cte("live", "SELECT idx, count(*) AS n FROM items WHERE q <> 0 GROUP BY idx", "items")
oracle("h_srp_opcount", "SELECT h, sum(n)::BIGINT AS ops, 'dense' AS density FROM coef_dense JOIN live USING (idx) GROUP BY h UNION ALL SELECT h, sum(n)::BIGINT, 'third' FROM coef JOIN live USING (idx) GROUP BY h", "coef", "coef_dense", "live")


def perm(d: int, perms: int, seed: int) -> str:
    return f"SELECT p, idx, row_number() OVER (PARTITION BY p ORDER BY {u(seed, 'p', 'idx')}, idx) - 1 AS pos FROM range({perms}) a(p), range({d}) b(idx)"


cte("layout", f"SELECT p, idx, pos, pos // 8 AS bin, pos % 8 AS off, p * 8 + pos // 8 AS h FROM ({perm(64, 8, 11)}) WHERE p * 8 + pos // 8 < 60")
cte("layout_full", f"SELECT p, idx, pos, 0 AS bin, pos AS off, p AS h FROM ({perm(64, 60, 11)}) WHERE pos < 8")
oracle("h_perm_bins", "SELECT layout.*, total FROM layout JOIN (SELECT idx, sum(q)::BIGINT AS total FROM items GROUP BY idx) USING (idx)", "layout", "items")


def winners(source: str, layout: str) -> str:
    return f"SELECT id, h, off AS val FROM (SELECT id, h, off, row_number() OVER (PARTITION BY id, h ORDER BY q DESC, off) AS n FROM {source} JOIN {layout} USING (idx)) WHERE n = 1"


def packed(source: str, k: int, radix: int) -> str:
    return f"SELECT id, h // {k} AS table_id, sum(val * ({radix} ** (h % {k}))::BIGINT)::BIGINT AS code FROM ({source}) GROUP BY ALL"


oracle("h_binmax_shared", packed(winners("items", "layout"), 6, 8), "items", "layout")
oracle("h_binmax_full", packed(winners("items", "layout_full"), 6, 8), "items", "layout_full")
oracle("h_meta_codes", f"SELECT id, h // 30 AS table_id, CAST('0x' || substr(md5(string_agg(val::VARCHAR, ',' ORDER BY h)), 1, 15) AS BIGINT) AS code FROM ({winners('items', 'layout')}) GROUP BY ALL", "items", "layout")

TOKENS = r"regexp_extract_all(lower(text), '\p{L}+')"


def hashed(dims: int) -> str:
    return f"SELECT id, idx, count(*)::DOUBLE AS val, (count(*) * {SCALE})::BIGINT AS q FROM (SELECT doc_id AS id, {u(5, 'w')} % {dims} AS idx FROM (SELECT doc_id, unnest({TOKENS}) AS w FROM documents)) GROUP BY ALL"


cte("docs", hashed(4096))
cte("docs64", hashed(64))
cte("layout_docs", f"SELECT p, idx, pos // 64 AS h, pos % 64 AS off FROM ({perm(4096, 1, 11)}) WHERE pos // 64 < 60")
cte("filled", winners("docs", "layout_docs"), "docs", "layout_docs")
cte("grid_docs", "SELECT id, h, val FROM (SELECT id, h FROM (SELECT DISTINCT id FROM filled), range(60) r(h)) LEFT JOIN filled USING (id, h)", "filled")
cte("clockwise", "SELECT g.id, g.h, arg_min(f.val, (f.h - g.h + 60) % 60) AS near, min((f.h - g.h + 60) % 60) AS far FROM grid_docs g JOIN filled f USING (id) GROUP BY ALL", "grid_docs", "filled")
oracle("h_densify_rotate", "SELECT id, h, (near + far * 64)::BIGINT AS val FROM clockwise", "clockwise")
oracle("h_dbinmax", packed("SELECT id, h, near AS val FROM clockwise", 6, 64), "clockwise")
oracle(
    "h_densify_probe",
    f"""SELECT g.id, g.h, coalesce(g.val, p.found, c.near) AS val FROM grid_docs g JOIN clockwise c USING (id, h)
LEFT JOIN (SELECT e.id, e.h, arg_min(f.val, a) AS found FROM grid_docs e, range(1, 17) r(a) JOIN filled f ON f.id = e.id AND f.h = {u(23, 'e.h', 'a')} % 60 WHERE e.val IS NULL GROUP BY ALL) p USING (id, h)""",
    "grid_docs", "clockwise", "filled",
)
oracle(
    "h_sparse_degeneracy",
    """SELECT family, h, max(n) AS commonest, count(*) AS codes FROM (
SELECT family, h, val, count(*) AS n FROM (SELECT 'plain' AS family, h, coalesce(val, 0) AS val FROM grid_docs UNION ALL SELECT 'densified', h, near FROM clockwise) GROUP BY ALL) GROUP BY family, h""",
    "grid_docs", "clockwise",
)
cte("minima", f"SELECT id, pos // 64 AS h, min(pos % 64) AS val FROM docs JOIN ({perm(4096, 1, 11).replace(u(11, 'p', 'idx'), u(11, 'idx'))}) USING (idx) GROUP BY ALL", "docs")
cte("oph", "SELECT g.id, g.h, (arg_min(f.val, (f.h - g.h + 64) % 64) + 65 * min((f.h - g.h + 64) % 64))::BIGINT AS val FROM (SELECT id, h FROM (SELECT DISTINCT id FROM minima), range(64) r(h)) g JOIN minima f USING (id) GROUP BY ALL", "minima")
oracle("h_oph", "SELECT * FROM oph", "oph")


def largest(by: str) -> str:
    return f"SELECT id, idx FROM (SELECT id, idx, row_number() OVER (PARTITION BY id ORDER BY {by} DESC, idx) AS n FROM items) WHERE n <= 16"


oracle("h_topk_threshold", largest("val"), "items")
oracle("h_topk_sort", largest("val"), "items")
oracle("h_topk_magnitude", largest("abs(val)"), "items")
cte("scaled", "SELECT vec_id AS id, list_transform(embedding, lambda x: x::DOUBLE * (label + 1)) AS vec FROM embeddings")
cte("scaled_norm", "SELECT id, vec, list_inner_product(vec, vec) AS n2, max(sqrt(list_inner_product(vec, vec))) OVER () AS top FROM scaled", "scaled")
oracle(
    "h_mips_transform",
    f"""SELECT id, 'completion' AS scheme, {r4('sqrt(greatest(0, 1 - n2 / top / top))')} AS v FROM scaled_norm
UNION ALL SELECT id, 'powers', {r4('pow(n2 * 0.83 * 0.83 / top / top, pow(2, i))')} FROM scaled_norm, range(3) r(i)""",
    "scaled_norm",
)
oracle("h_l2_codes", f"SELECT id, h, floor((sum(q * c) + {u(29, 'h')} % {int(2.5 * SCALE)}) / {float(int(2.5 * SCALE))})::BIGINT AS val FROM items JOIN coef_dense USING (idx) GROUP BY id, h", "items", "coef_dense")
cte("likeness", "SELECT q.id, q.target_id, q.s, list_cosine_similarity(q.vec, i.vec) AS c FROM qvec q JOIN ivec i ON i.id = q.target_id", "qvec", "ivec")
cte("chances", "SELECT id, s, 1 - acos(least(1, greatest(-1, c))) / pi() AS p FROM likeness WHERE NOT isnan(c)", "likeness")
oracle("th_srp_collision", f"SELECT id, s, {r4('p')} AS p FROM chances", "chances")

# index
oracle("ix_entries", "SELECT table_id, code, id AS item_id FROM icodes", "icodes")
oracle("ix_bucket_stats", f"SELECT table_id, count(*) AS buckets, max(n) AS largest, {r4('avg(n)')} AS mean_size, sum(CASE WHEN n > 32 THEN 1 ELSE 0 END)::BIGINT AS over_cap FROM (SELECT table_id, code, count(*) AS n FROM icodes GROUP BY ALL) GROUP BY table_id", "icodes")
cte("coef3", signs(64, 30, 11))
cte("arrivals", f"SELECT table_id, code, id AS item_id, row_number() OVER (PARTITION BY table_id, code ORDER BY id) AS arrival FROM ({codes('items', 'coef3', 3, 30)})", "items", "coef3")
cte("written", f"SELECT *, CASE WHEN arrival <= 32 THEN arrival - 1 WHEN {u(7, 'table_id', 'code', 'arrival')} % arrival < 32 THEN {u(7, 'table_id', 'code', 'arrival')} % arrival END AS slot FROM arrivals", "arrivals")
oracle("ix_reservoir", "SELECT table_id, code, slot, item_id FROM (SELECT *, row_number() OVER (PARTITION BY table_id, code, slot ORDER BY arrival DESC) AS n FROM written WHERE slot IS NOT NULL) WHERE n = 1", "written")
oracle("ix_fifo", "SELECT table_id, code, slot, arg_max(item_id, arrival) AS item_id FROM (SELECT *, (arrival - 1) % 32 AS slot FROM arrivals) GROUP BY ALL", "arrivals")
oracle("ix_priority", f"SELECT table_id, code, n - 1 AS slot, item_id FROM (SELECT *, row_number() OVER (PARTITION BY table_id, code ORDER BY {u(7, 'table_id', 'code', 'item_id')}, item_id) AS n FROM arrivals) WHERE n <= 32", "arrivals")
oracle("ix_write_cost", "SELECT count(*) AS arrivals, count(slot) AS reservoir_writes, count(*) AS fifo_writes FROM written", "written")


def due(n0: float, lam: float) -> str:
    s = f"(SELECT sum({n0}::DOUBLE * exp({lam}::DOUBLE * i)) FROM range(t) r(i))"
    return f"SELECT t, {r4(s)} AS due_at, ceil(round({s}, 9))::BIGINT AS fire_iter"


oracle("up_schedule", f"{due(50, 0.1)} FROM range(1, 21) a(t)")
oracle("up_schedule_flat", f"{due(50, 0)}, 'constant' AS plan FROM range(1, 21) a(t) UNION ALL {due(1, 0)}, 'every step' FROM range(1, 21) a(t)")


def moved(n: int) -> str:
    v = f"CASE WHEN idx < {n} THEN -val ELSE val END"
    return f"SELECT id, idx, {v} AS val, floor(({v}) * {SCALE})::BIGINT AS q FROM items"


for _n in (1, 4, 16, 64):
    cte(f"moved{_n}", moved(_n), "items")
    cte(f"codes{_n}", codes(f"moved{_n}", "coef", 6, 60), f"moved{_n}", "coef")
oracle("up_incremental", "SELECT * FROM codes4", "codes4")
oracle("up_full_recompute", "SELECT * FROM codes4", "codes4")
oracle("up_bucket_moves", "SELECT o.id AS item_id, o.table_id, o.code AS old_code, n.code AS new_code FROM icodes o JOIN codes1 n USING (id, table_id) WHERE o.code <> n.code", "icodes", "codes1")

# sampling
oracle("pr_probe", "SELECT * FROM probes", "probes")
oracle("pr_union", "SELECT DISTINCT query_id, item_id FROM probes", "probes")
oracle("pr_intersection", "SELECT query_id, item_id FROM freq WHERE freq = 10", "freq")
cte("torder", f"SELECT query_id, table_id, row_number() OVER (PARTITION BY query_id ORDER BY {u(3, 'query_id', 'table_id')}, table_id) AS rank FROM qcodes", "qcodes")
cte("first_rank", "SELECT query_id, item_id, min(rank) AS first_rank FROM probes JOIN torder USING (query_id, table_id) GROUP BY ALL", "probes", "torder")
cte("tau", "SELECT r.query_id, min(r.first_rank) AS tau FROM (SELECT DISTINCT query_id, first_rank FROM first_rank) r WHERE (SELECT count(*) FROM first_rank f WHERE f.query_id = r.query_id AND f.first_rank <= r.first_rank) >= 20 GROUP BY r.query_id", "first_rank")
cte("vanilla", "SELECT query_id, item_id, first_rank FROM first_rank LEFT JOIN tau USING (query_id) WHERE first_rank <= coalesce(tau, 10)", "first_rank", "tau")
oracle("pr_vanilla", "SELECT * FROM vanilla", "vanilla")
oracle("pr_vanilla_staged", "SELECT * FROM vanilla", "vanilla")
oracle("pr_vanilla_trim", f"SELECT query_id, item_id, first_rank FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY first_rank, {u(3, 'query_id', 'item_id')}, item_id) AS n FROM vanilla) WHERE n <= 20", "vanilla")
oracle("pr_single_bucket", "SELECT query_id, item_id FROM first_rank WHERE first_rank = 1", "first_rank")
cte("topfreq", "SELECT query_id, item_id, freq FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY freq DESC, item_id) AS n FROM freq) WHERE n <= 20", "freq")
oracle("pr_topfreq", "SELECT * FROM topfreq", "topfreq")
oracle("pr_threshold", "SELECT * FROM freq WHERE freq >= 2", "freq")
oracle("pr_freq_hist", "SELECT freq, count(*) AS pairs FROM freq GROUP BY freq", "freq")
oracle(
    "pr_cost",
    """SELECT q.query_id, coalesce(rows, 0) AS rows, coalesce(distinct_items, 0) AS distinct_items, coalesce(tau, 10) AS tau, coalesce(selected, 0) AS selected
FROM (SELECT DISTINCT query_id FROM qcodes) q LEFT JOIN (SELECT query_id, count(*) AS rows, count(DISTINCT item_id) AS distinct_items FROM probes GROUP BY ALL) p USING (query_id)
LEFT JOIN tau USING (query_id) LEFT JOIN (SELECT query_id, count(*) AS selected FROM vanilla GROUP BY ALL) v USING (query_id)""",
    "qcodes", "probes", "tau", "vanilla",
)
cte("places", "SELECT id AS item_id, row_number() OVER (ORDER BY id) - 1 AS place, count(*) OVER () AS total FROM ivec", "ivec")
cte("uniform_sizes", "SELECT query_id, count(*) AS n FROM vanilla GROUP BY ALL", "vanilla")
cte("uniform_steps", f"SELECT query_id, n, total, {u(19, 'query_id')} % total AS start, (SELECT min(x) FROM (SELECT {u(20, 'query_id')} % (total - 1) + 1 + r AS x FROM range(512) t(r)) WHERE gcd(x, total) = 1) AS step FROM uniform_sizes, (SELECT count(*) AS total FROM places)", "uniform_sizes", "places")
oracle("pr_uniform_control", "SELECT query_id, item_id FROM (SELECT query_id, total, start, step, unnest(range(1, n + 1)) AS k FROM uniform_steps) JOIN places ON place = (start + k * step) % places.total", "uniform_steps", "places")
cte("mips_items", f"SELECT id, idx, val, floor(val * {SCALE})::BIGINT AS q FROM (SELECT id, i AS idx, CASE WHEN i < 64 THEN vec[i + 1] / top ELSE sqrt(greatest(0, 1 - n2 / top / top)) END AS val FROM scaled_norm, range(65) r(i))", "scaled_norm")
cte("mips_queries", f"SELECT id, idx, floor(val * {SCALE})::BIGINT AS q FROM (SELECT id, i AS idx, CASE WHEN i < 64 THEN vec[i + 1] / sqrt(list_inner_product(vec, vec)) ELSE 0 END AS val FROM qvec, range(65) r(i) WHERE s = 0)", "qvec")
cte("coef65", signs(65, 60, 11))
cte("mips_probes", f"SELECT q.id AS query_id, i.id AS item_id, count(*) AS freq FROM ({codes('mips_queries', 'coef65', 6, 60)}) q JOIN ({codes('mips_items', 'coef65', 6, 60)}) i USING (table_id, code) GROUP BY ALL HAVING count(*) >= 2", "mips_queries", "mips_items", "coef65")
oracle("pr_mips", "SELECT * FROM mips_probes", "mips_probes")
COS = "(round(list_cosine_similarity(q.vec, i.vec), 4) + 0.0)"
cte("scores", f"SELECT q.id AS query_id, i.id AS item_id, {COS} AS score FROM qvec q, ivec i", "qvec", "ivec")
oracle("pr_law_deciles", "SELECT least(9, floor((score + 1) * 5))::BIGINT AS tenth, count(*) AS pairs, count(freq) AS selected FROM scores LEFT JOIN freq USING (query_id, item_id) WHERE query_id % 4 = 0 GROUP BY ALL", "scores", "freq")
cte("best", "SELECT * FROM (SELECT query_id, item_id, score, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, item_id) AS rank FROM scores) WHERE rank <= 10", "scores")
oracle("nn_exact_topk", "SELECT * FROM best", "best")
oracle("nn_lsh_topk", "SELECT * FROM (SELECT query_id, item_id, score, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, item_id) AS rank FROM scores JOIN freq USING (query_id, item_id)) WHERE rank <= 10", "scores", "freq")
oracle("nn_lsh_l2", f"SELECT * FROM (SELECT query_id, item_id, score, row_number() OVER (PARTITION BY query_id ORDER BY score, item_id) AS rank FROM (SELECT query_id, item_id, {r4('list_distance(q.vec, i.vec)')} AS score FROM freq JOIN qvec q ON q.id = query_id JOIN ivec i ON i.id = item_id WHERE freq >= 2)) WHERE rank <= 3", "freq", "qvec", "ivec")
oracle("nn_recall", "SELECT -1 AS s, count(*) AS relevant, count(freq) AS found FROM best LEFT JOIN freq USING (query_id, item_id) UNION ALL SELECT s, count(*), count(freq) FROM qvec LEFT JOIN freq ON freq.query_id = qvec.id AND freq.item_id = target_id GROUP BY s", "best", "freq", "qvec")
cte("coef_many", signs(64, 180, 11))
cte("probes_many", f"SELECT q.id AS query_id, table_id, i.id AS item_id FROM ({codes('planted', 'coef_many', 6, 180)}) q JOIN ({codes('items', 'coef_many', 6, 180)}) i USING (table_id, code)", "planted", "items", "coef_many")
oracle("nn_recall_by_tables", "SELECT n::INTEGER AS tables, count(*) AS candidates, sum((item_id = query_id // 4)::BIGINT)::BIGINT AS found FROM (SELECT query_id, item_id, min(table_id) AS t FROM probes_many GROUP BY ALL), range(1, 31) v(n) WHERE t < n GROUP BY n", "probes_many")
oracle("nn_exact_pairs", "SELECT query_id, item_id, score FROM (SELECT a.id AS query_id, i.id AS item_id, (round(list_cosine_similarity(a.vec, i.vec), 4) + 0.0) AS score FROM ivec a, ivec i WHERE a.id < i.id) WHERE score >= 0.4", "ivec")

# laws
oracle("th_union_curve", f"SELECT id, k AS \"K\", {r4('1 - pow(1 - pow(p, k), 10)')} AS pr FROM chances, (VALUES (1), (2), (4), (6)) b(k)", "chances")
oracle("th_vanilla_curve", f"SELECT id, tau, {r4('pow(p, tau) * pow(1 - p, 10 - tau)')} AS printed, {r4('1 - pow(1 - p, tau)')} AS probed FROM chances, range(1, 11) b(tau)", "chances")
cte("binomial", "SELECT * FROM (VALUES " + ", ".join(f"({i}, {math.comb(10, i)})" for i in range(11)) + ") b(j, c)")
oracle("th_threshold_curve", f"SELECT id, m, {r4('sum(c * pow(p, j) * pow(1 - p, 10 - j))')} AS pr FROM chances, range(1, 11) b(m), binomial WHERE j >= m GROUP BY id, m", "chances", "binomial")
cte("by_label", "SELECT label, count(*) FILTER (s = 0) AS n, 1 - acos(avg(c) FILTER (s = 4)) / pi() AS p1, 1 - acos(avg(c) FILTER (s = 16)) / pi() AS p2 FROM likeness JOIN embeddings ON vec_id = target_id WHERE NOT isnan(c) GROUP BY label HAVING count(*) FILTER (s = 0) > 1", "likeness")
RHO = "(ln(p1) / ln(p2))"
oracle("th_rho", f"SELECT label, n, {r4(RHO)} AS rho, {r4(f'log10(pow(n, {RHO}) * ln(n))')} AS log_time, {r4(f'log10(pow(n, 1 + {RHO}))')} AS log_space, ceil(ln(n) / ln(1 / p2) - 1e-9)::BIGINT AS k, ceil(pow(n, {RHO}) - 1e-9)::BIGINT AS tables FROM by_label", "by_label")
cte("kept", "SELECT s, id, m, sum(c * pow(p, j) * pow(1 - p, 10 - j)) AS law FROM chances, range(1, 11) b(m), binomial WHERE j >= m GROUP BY s, id, m", "chances", "binomial")
oracle("th_fpfn", f"SELECT m, {r4('avg(1 - law) FILTER (s <= 4)')} AS missed_good, {r4('avg(law) FILTER (s = 16)')} AS kept_bad FROM kept GROUP BY m", "kept")
oracle(
    "th_hash_costs",
    """SELECT item, ops::BIGINT AS ops FROM (SELECT count(*) AS n FROM embeddings) a, (SELECT count(*) AS nnz, count(DISTINCT id) AS docs FROM docs) b,
LATERAL (VALUES ('srp dense', n * 60 * 64), ('srp third', n * 60 * 21), ('bin-argmax full space', 60 * 64), ('bin-argmax shared space', 8 * 64), ('bin-argmax time', n * 60 * 8), ('densified bin-argmax', nnz),
('dense bin-argmax on sparse', docs * 60 * 64), ('incremental srp, 4 changed', n * 60 * 4), ('entries', n * 10)) v(item, ops)""",
    "docs",
)

# network
SIZES = (64, 32, 20)
cte("weights", " UNION ALL ".join(f"SELECT {l} AS layer, neuron, idx, CASE WHEN idx < 0 THEN 0.0 ELSE ({u(31, l, 'neuron', 'idx')} / {float(1 << 60)} * 2 - 1) * {1 / SIZES[l - 1] ** 0.5!r} END::DOUBLE AS w FROM range({SIZES[l]}) a(neuron), range(-1, {SIZES[l - 1]}) b(idx)" for l in (1, 2)))
def neurons(l: int) -> str:
    """The last layer has a neuron a part."""
    return "(SELECT p_partkey AS neuron FROM part) a" if l == 2 else f"range({SIZES[l]}) a(neuron)"


cte("wide_weights", " UNION ALL ".join(f"SELECT {l} AS layer, neuron, idx, CASE WHEN idx < 0 THEN 0.0 ELSE ({u(31, l, 'neuron', 'idx')} / {float(1 << 60)} * 2 - 1) * {1 / SIZES[l - 1] ** 0.5!r} END::DOUBLE AS w FROM {neurons(l)}, range(-1, {SIZES[l - 1]}) b(idx)" for l in (1, 2)))
oracle("net_init", f"SELECT layer, neuron, idx, {r4('w')} AS w FROM wide_weights", "wide_weights")
cte("bins", "SELECT greatest(1, count(*) // 4096) AS bins FROM documents")
cte("batch_no", f"SELECT sample, ((row_number() OVER (PARTITION BY draw % bins ORDER BY draw, sample) - 1) // 64 * bins + draw % bins)::BIGINT AS batch_no FROM (SELECT doc_id AS sample, {u(37, 'doc_id')} AS draw FROM documents), bins", "bins")
oracle("net_batch", "SELECT * FROM batch_no", "batch_no")
for _l in (1, 2):
    cte(f"wl{_l}", f"SELECT neuron AS id, idx, floor(w * {SCALE})::BIGINT AS q FROM weights WHERE layer = {_l} AND idx >= 0", "weights")
    cte(f"wcoef{_l}", signs(SIZES[_l - 1], 24, 40 + _l))
    cte(f"wcodes{_l}", codes(f"wl{_l}", f"wcoef{_l}", 4, 24), f"wl{_l}", f"wcoef{_l}")
cte("wide_q", f"SELECT neuron AS id, idx, floor(w * {SCALE})::BIGINT AS q FROM wide_weights WHERE layer = 2 AND idx >= 0", "wide_weights")
cte("wide_codes", codes("wide_q", "wcoef2", 4, 24), "wide_q", "wcoef2")
oracle("net_layer_index", "SELECT table_id, code, id AS item_id, 1 AS layer FROM wcodes1 UNION ALL SELECT table_id, code, id, 2 FROM wide_codes", "wcodes1", "wide_codes")
cte("x0", f"SELECT id AS sample, idx, val / 16 AS val, floor(val / 16 * {SCALE})::BIGINT AS q FROM docs64", "docs64")


def active(layer: int, inputs: str) -> None:
    """Vanilla sampling of at least eight neurons."""
    n = layer
    cte(f"xq{n}", f"SELECT sample AS id, idx, q FROM {inputs}", inputs)
    cte(f"xc{n}", codes(f"xq{n}", f"wcoef{n}", 4, 24), f"xq{n}", f"wcoef{n}")
    cte(f"xo{n}", f"SELECT id, table_id, code, row_number() OVER (PARTITION BY id ORDER BY {u(3, 'id', 'table_id')}, table_id) AS rank FROM xc{n}", f"xc{n}")
    cte(f"xf{n}", f"SELECT x.id AS sample, w.id AS neuron, min(rank) AS first_rank FROM xo{n} x JOIN wcodes{n} w USING (table_id, code) GROUP BY ALL", f"xo{n}", f"wcodes{n}")
    cte(f"active{n}", f"SELECT sample, neuron FROM xf{n} f WHERE first_rank <= coalesce((SELECT min(r) FROM range(1, 7) t(r) WHERE (SELECT count(*) FROM xf{n} g WHERE g.sample = f.sample AND g.first_rank <= r) >= 8), 6)", f"xf{n}")


active(1, "x0")
oracle("net_active", "SELECT * FROM active1", "active1")


def forward(inputs: str, act: str, layer: int) -> str:
    return f"SELECT a.sample, a.neuron, sum(w * val) AS z FROM {act} a JOIN (SELECT sample, idx, val FROM {inputs} UNION ALL SELECT DISTINCT sample, -1, 1.0 FROM {inputs}) x USING (sample) JOIN weights w ON w.neuron = a.neuron AND w.idx = x.idx AND layer = {layer} GROUP BY ALL"


cte("z1", forward("x0", "active1", 1), "x0", "active1", "weights")
cte("h1", f"SELECT sample, neuron AS idx, z AS val, floor(z * {SCALE})::BIGINT AS q FROM z1 WHERE z > 0", "z1")
active(2, "h1")
cte("label", r"SELECT doc_id AS sample, CAST(regexp_extract(source, '(\d+)', 1) AS BIGINT) AS label FROM documents WHERE doc_id IN (SELECT sample FROM x0)", "x0")
cte("active2l", "SELECT sample, neuron FROM active2 UNION SELECT sample, label FROM label", "active2", "label")
cte("hb", "SELECT sample, idx, val FROM h1 UNION ALL SELECT DISTINCT sample, 0, 0.0 FROM x0 WHERE sample NOT IN (SELECT sample FROM h1)", "h1", "x0")
cte("z2", forward("hb", "active2l", 2), "hb", "active2l", "weights")
oracle("net_forward", f"SELECT 1 AS layer, sample, neuron, {r4('z')} AS z FROM z1 UNION ALL SELECT 2, sample, neuron, {r4('z')} FROM z2", "z1", "z2")
cte("every1", "SELECT DISTINCT sample, neuron FROM x0, range(32) r(neuron)", "x0")
oracle("net_forward_full", f"SELECT sample, neuron, {r4('z')} AS z FROM ({forward('x0', 'every1', 1)})", "x0", "every1", "weights")
cte("p2", "SELECT sample, neuron, exp(z) / sum(exp(z)) OVER (PARTITION BY sample) AS p FROM z2", "z2")
oracle("net_softmax", f"SELECT sample, neuron, {r4('p')} AS p FROM p2", "p2")
cte("delta2", "SELECT sample, neuron, p - CASE WHEN label IS NULL THEN 0 ELSE 1 END AS delta FROM p2 LEFT JOIN label USING (sample) WHERE neuron = label OR label IS NOT NULL", "p2", "label")
CTES["delta2"] = (("p2", "label"), "SELECT p2.sample, neuron, p - (neuron = label)::INT AS delta FROM p2 JOIN label USING (sample)")
cte("delta1", "SELECT d.sample, w.idx AS neuron, sum(delta * w) AS delta FROM delta2 d JOIN weights w ON layer = 2 AND w.neuron = d.neuron AND w.idx >= 0 JOIN z1 ON z1.sample = d.sample AND z1.neuron = w.idx AND z > 0 GROUP BY ALL", "delta2", "weights", "z1")


def grads(delta: str, inputs: str, layer: int) -> str:
    return f"SELECT {layer} AS layer, neuron, idx, sum(delta * val) / (SELECT count(DISTINCT sample) FROM x0) AS g FROM {delta} JOIN (SELECT sample, idx, val FROM {inputs} UNION ALL SELECT DISTINCT sample, -1, 1.0 FROM {inputs}) USING (sample) GROUP BY ALL"


cte("grads", grads("delta2", "hb", 2) + " UNION ALL " + grads("delta1", "x0", 1), "delta2", "hb", "delta1", "x0")
oracle("net_grad", f"SELECT * FROM (SELECT layer, neuron, idx, {r4('g')} AS g FROM grads) WHERE g <> 0", "grads")
cte("after", "SELECT layer, neuron, idx, w - 0.5 * coalesce(g, 0) AS w FROM weights LEFT JOIN grads USING (layer, neuron, idx)", "weights", "grads")
oracle("net_step", f"SELECT layer, neuron, idx, {r4('w')} AS w FROM after", "after")
oracle("net_active_fraction", "SELECT 1 AS layer, count(*) AS active, count(DISTINCT neuron) AS neurons_used FROM z1 UNION ALL SELECT 2, count(*), count(DISTINCT neuron) FROM z2", "z1", "z2")
cte("full1", "SELECT sample, neuron AS idx, greatest(z, 0) AS val FROM (" + forward("x0", "every1", 1).replace("weights w", "after w") + ")", "x0", "every1", "after")
cte("every2", "SELECT DISTINCT sample, neuron FROM x0, range(20) r(neuron)", "x0")
oracle("net_predict", f"SELECT sample, neuron AS label, s AS score FROM (SELECT *, row_number() OVER (PARTITION BY sample ORDER BY s DESC, neuron) AS n FROM (SELECT sample, neuron, {r4('z')} AS s FROM ({forward('full1', 'every2', 2).replace('weights w', 'after w')}))) WHERE n = 1", "full1", "every2", "after")

# workloads
_w1 = []
for _k, _t in ((4, 10), (6, 10), (6, 20), (8, 30)):
    cte(f"coef_{_k}_{_t}", signs(64, _k * _t, 11))
    cte(f"found_{_k}_{_t}", f"SELECT DISTINCT q.id AS query_id, i.id AS item_id FROM ({codes('planted', f'coef_{_k}_{_t}', _k, _k * _t)}) q JOIN ({codes('items', f'coef_{_k}_{_t}', _k, _k * _t)}) i USING (table_id, code)", "planted", "items", f"coef_{_k}_{_t}")
    _w1.append(f"SELECT {_k} AS \"K\", {_t} AS \"L\", query_id % 4 AS plant, count(*) AS candidates, sum((item_id = query_id // 4)::BIGINT)::BIGINT AS found FROM found_{_k}_{_t} GROUP BY query_id % 4")
oracle("w1_recall_grid", " UNION ALL ".join(_w1), *[f"found_{k}_{t}" for k, t in ((4, 10), (6, 10), (6, 20), (8, 30))])
cte("purchases", "SELECT o_custkey AS custkey, l_partkey AS partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
cte("neurons", f"SELECT id, idx, val, (val * {SCALE})::BIGINT AS q FROM (SELECT partkey AS id, {u(13, 'custkey')} % 64 AS idx, sum(1.0::DOUBLE - 2 * (({u(13, 'custkey')} // 64) % 2)) AS val FROM purchases GROUP BY ALL) WHERE val <> 0", "purchases")
cte("baskets", f"SELECT id, idx, floor(val * {SCALE})::BIGINT AS q FROM (SELECT custkey AS id, idx, sum(val) / any_value(n) AS val FROM purchases JOIN neurons ON neurons.id = partkey JOIN (SELECT custkey, count(*) AS n FROM purchases GROUP BY ALL) USING (custkey) GROUP BY custkey, idx)", "purchases", "neurons")
cte("ncodes", codes("neurons", "coef", 6, 60), "neurons", "coef")
cte("bcodes", codes("baskets", "coef", 6, 60), "baskets", "coef")
cte("nprobes", "SELECT b.id AS query_id, table_id, n.id AS item_id FROM bcodes b JOIN ncodes n USING (table_id, code)", "bcodes", "ncodes")
cte("nfreq", "SELECT query_id, item_id, count(*) AS freq FROM nprobes GROUP BY ALL", "nprobes")
cte("norder", f"SELECT id AS query_id, table_id, row_number() OVER (PARTITION BY id ORDER BY {u(3, 'id', 'table_id')}, table_id) AS rank FROM bcodes", "bcodes")
cte("nfirst", "SELECT query_id, first_rank, count(*) AS n FROM (SELECT query_id, item_id, min(rank) AS first_rank FROM nprobes JOIN norder USING (query_id, table_id) GROUP BY ALL) GROUP BY ALL", "nprobes", "norder")
cte("nupto", "SELECT *, sum(n) OVER (PARTITION BY query_id ORDER BY first_rank) - n AS before FROM nfirst", "nfirst")
oracle(
    "w3_strategies",
    "SELECT 'hard_threshold' AS strategy, 0 AS beta, count(*) AS selected FROM nfreq WHERE freq >= 2 UNION ALL SELECT 'vanilla', beta, (SELECT sum(n) FROM nupto WHERE before < beta)::BIGINT FROM (VALUES (10), (100), (1000)) b(beta)"
    " UNION ALL SELECT 'top_frequency', beta, (SELECT sum(least(c, beta)) FROM (SELECT count(*) AS c FROM nfreq GROUP BY query_id))::BIGINT FROM (VALUES (10), (100), (1000)) b(beta)",
    "nfreq", "nupto",
)
cte("narrive", "SELECT table_id, code, row_number() OVER (PARTITION BY table_id, code ORDER BY id) AS arrival FROM ncodes", "ncodes")
oracle(
    "w4_insertion",
    f"""SELECT policy, cap, (SELECT sum(least(cap, n)) FROM (SELECT count(*) AS n FROM narrive GROUP BY table_id, code))::BIGINT AS kept,
CASE policy WHEN 'fifo' THEN (SELECT count(*) FROM narrive) ELSE (SELECT count(*) FROM narrive WHERE arrival <= cap OR {u(7, 'table_id', 'code', 'arrival')} % arrival < cap) END AS writes
FROM (VALUES ('reservoir'), ('fifo')) p(policy), (VALUES (8), (32), (128)) c(cap)""",
    "narrive",
)
oracle("w7_staleness", " UNION ALL ".join(f"SELECT {n} AS changed, count(*) AS moves, count(DISTINCT o.id) AS items FROM icodes o JOIN codes{n} n USING (id, table_id) WHERE o.code <> n.code" for n in (1, 4, 16, 64)), "icodes", "codes1", "codes4", "codes16", "codes64")
oracle("w8_update_work", "SELECT changed, sum((idx < changed)::BIGINT)::BIGINT * any_value(n) AS incremental, count(*) * any_value(n) AS \"full\" FROM coef, (VALUES (1), (4), (16), (64)) v(changed), (SELECT count(*) AS n FROM embeddings) GROUP BY changed", "coef")
# digits of 128 do not fit eight times into 62 bits less one: the listed form is hashed
cte("bands", packed("SELECT * FROM oph", 8, 128) if 128**8 < 1 << 62 else "SELECT id, h // 8 AS table_id, CAST('0x' || substr(md5(string_agg(val::VARCHAR, ',' ORDER BY h)), 1, 15) AS BIGINT) AS code FROM oph GROUP BY ALL", "oph")
cte("band_pairs", "SELECT a.id AS a, b.id AS b, count(*) AS bands FROM bands a JOIN bands b USING (table_id, code) WHERE a.id < b.id GROUP BY ALL", "bands")
oracle("w9_set_families", "SELECT * FROM band_pairs", "band_pairs")
cte("doc_n", "SELECT id, count(*) AS n FROM docs GROUP BY id", "docs")
oracle("w9_exact_jaccard", f"SELECT a, b, {r4('n / (na + nb - n)')} AS jaccard FROM (SELECT p.a, p.b, count(*)::DOUBLE AS n FROM band_pairs p JOIN docs x ON x.id = a JOIN docs y ON y.id = b AND y.idx = x.idx GROUP BY ALL) JOIN (SELECT id AS a, n AS na FROM doc_n) USING (a) JOIN (SELECT id AS b, n AS nb FROM doc_n) USING (b)", "band_pairs", "docs", "doc_n")
oracle("w10_mips_bias", "SELECT count(*) AS pairs, round(avg(list_inner_product(q.vec, i.vec)), 3) + 0.0 AS mean_selected FROM mips_probes JOIN qvec q ON q.id = query_id JOIN scaled i ON i.id = item_id", "mips_probes", "qvec", "scaled")

# families side by side
cte("layout_two", f"SELECT idx, pos % 8 AS off, p * 8 + pos // 8 AS h FROM ({perm(64, 3, 11)}) WHERE p * 8 + pos // 8 < 20")
cte("places64", f"SELECT idx, row_number() OVER (ORDER BY {u(11, 'idx')}, idx) - 1 AS pos FROM range(64) b(idx)")


def rotated(minima: str, bins: int, far: int) -> str:
    """Empty bins take the next full one's value, and ``far`` for each step to it."""
    return f"SELECT g.id, g.h, (arg_min(f.val, (f.h - g.h + {bins}) % {bins}) + {far} * min((f.h - g.h + {bins}) % {bins}))::BIGINT AS val FROM (SELECT id, h FROM (SELECT DISTINCT id FROM {minima}), range({bins}) r(h)) g JOIN {minima} f USING (id) GROUP BY ALL"


def shifted(source: str) -> str:
    width = int(0.5 * SCALE)
    val = f"SELECT id, h, floor((sum(q * c) + {u(12, 'h')} % {width}) / {float(width)})::BIGINT AS val FROM {source} JOIN coef_steps USING (idx) GROUP BY id, h"
    return f"SELECT id, h // 4 AS table_id, CAST('0x' || substr(md5(string_agg(val::VARCHAR, ',' ORDER BY h)), 1, 15) AS BIGINT) AS code FROM ({val}) GROUP BY ALL"


cte("coef_steps", signs(64, 40, 11, True))
for _s in ("items", "planted"):
    cte(f"argmax_{_s}", packed(winners(_s, "layout_two"), 2, 8), _s, "layout_two")
    cte(f"minima_{_s}", f"SELECT id, pos // 4 AS h, min(pos % 4) AS val FROM (SELECT id, idx, row_number() OVER (PARTITION BY id ORDER BY val DESC, idx) AS n FROM {_s}) JOIN places64 USING (idx) WHERE n <= 16 GROUP BY ALL", _s, "places64")
    cte(f"sets_{_s}", packed(rotated(f"minima_{_s}", 16, 5), 2, 160), f"minima_{_s}")
    cte(f"steps_{_s}", shifted(_s), _s, "coef_steps")
_families = []
for _name, _codes in (("bin_argmax", "argmax"), ("densified", "argmax"), ("set_minima", "sets"), ("shifted_steps", "steps")):
    cte(f"met_{_codes}", f"SELECT DISTINCT q.id AS query_id, i.id AS item_id FROM {_codes}_planted q JOIN {_codes}_items i USING (table_id, code)", f"{_codes}_planted", f"{_codes}_items")
    cte(f"ranked_{_codes}", f"SELECT query_id, item_id, item_id = query_id // 4 AS hit, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, item_id) AS rank FROM met_{_codes} JOIN scores USING (query_id, item_id)", f"met_{_codes}", "scores")
    _families.append(f"SELECT '{_name}' AS family, query_id % 4 AS plant, count(*) AS candidates, count_if(hit)::BIGINT AS found, count_if(hit AND rank = 1)::BIGINT AS found_at_1, count_if(hit AND rank <= 10)::BIGINT AS found_at_10 FROM ranked_{_codes} GROUP BY query_id % 4")
oracle("w1_families", " UNION ALL ".join(_families), "ranked_argmax", "ranked_sets", "ranked_steps")
cte("coef_one", signs(64, 10, 11))
cte("freq_one", f"SELECT q.id AS query_id, i.id AS item_id, count(*) AS freq FROM ({codes('planted', 'coef_one', 1, 10)}) q JOIN ({codes('items', 'coef_one', 1, 10)}) i USING (table_id, code) GROUP BY ALL", "planted", "items", "coef_one")
oracle(
    "w2_threshold_points",
    "SELECT least(19, floor((1 - acos(score) / pi()) * 20))::BIGINT AS twentieth, count(*) AS pairs, " + ", ".join(f"count_if(freq >= {m})::BIGINT AS selected_{m}" for m in (1, 3, 5, 7, 9)) + " FROM scores LEFT JOIN freq_one USING (query_id, item_id) GROUP BY 1",
    "scores", "freq_one",
)
cte("nread", "SELECT query_id, rank, count(*) AS bucket FROM nprobes JOIN norder USING (query_id, table_id) GROUP BY ALL", "nprobes", "norder")
cte("nsizes", "SELECT query_id, count(*) AS n, sum(freq) AS rows FROM nfreq GROUP BY query_id", "nfreq")
_read = "(SELECT coalesce(sum(bucket), 0) FROM nread LEFT JOIN (SELECT query_id, min(first_rank) AS tau FROM nupto WHERE before + n >= beta GROUP BY query_id) USING (query_id) WHERE tau IS NULL OR rank <= tau)::BIGINT"
oracle(
    "w3_work",
    "SELECT 'hard_threshold' AS strategy, 0 AS beta, sum(rows)::BIGINT AS rows_read, 0 AS compared FROM nsizes"
    + "".join(f" UNION ALL SELECT 'vanilla', {b}, {_read.replace('beta', str(b))}, 0 UNION ALL SELECT 'top_frequency', {b}, sum(rows)::BIGINT, sum(floor(n * ln(n)))::BIGINT FROM nsizes" for b in (10, 100, 1000, 10000)),
    "nread", "nsizes", "nupto",
)
cte("like_documents", "SELECT a, b FROM (SELECT x.id AS a, y.id AS b, count(*) AS n FROM docs x JOIN docs y USING (idx) WHERE x.id < y.id GROUP BY ALL) JOIN (SELECT id AS a, n AS na FROM doc_n) USING (a) JOIN (SELECT id AS b, n AS nb FROM doc_n) USING (b) WHERE 2 * n >= na + nb - n", "docs", "doc_n")
cte("bands_dense", packed("SELECT id, h, near AS val FROM clockwise", 6, 64), "clockwise")
cte("bands_plain", packed("SELECT id, h, coalesce(val, 0) AS val FROM grid_docs", 6, 64), "grid_docs")
_recall = []
for _name, _bands in (("set_minima", "bands"), ("densified_argmax", "bands_dense"), ("plain_argmax", "bands_plain")):
    cte(f"pairs_{_name}", f"SELECT DISTINCT x.id AS a, y.id AS b FROM {_bands} x JOIN {_bands} y USING (table_id, code) WHERE x.id < y.id", _bands)
    _recall.append(f"SELECT '{_name}' AS family, count(*) AS pairs, count(l.a) AS found, (SELECT count(*) FROM like_documents) AS \"like\" FROM pairs_{_name} p LEFT JOIN like_documents l ON l.a = p.a AND l.b = p.b")
oracle("w9_recall", " UNION ALL ".join(_recall), "like_documents", "pairs_set_minima", "pairs_densified_argmax", "pairs_plain_argmax")
cte("bench_sets", hashed(4096).replace("doc_id", "item_id").replace("FROM documents", "FROM benchmark"))
cte("places4096", f"SELECT idx, row_number() OVER (ORDER BY {u(11, 'idx')}, idx) - 1 AS pos FROM range(4096) b(idx)")
for _s in ("docs", "bench_sets"):
    cte(f"minima_{_s}", f"SELECT id, pos // 64 AS h, min(pos % 64) AS val FROM {_s} JOIN places4096 USING (idx) GROUP BY ALL", _s, "places4096")
    cte(f"sets_{_s}", packed(rotated(f"minima_{_s}", 64, 65), 2, 8320), f"minima_{_s}")
oracle("w9_benchmark_overlap", "SELECT d.id AS doc_id, b.id AS bench_id, count(*) AS bands FROM sets_docs d JOIN sets_bench_sets b USING (table_id, code) GROUP BY ALL", "sets_docs", "sets_bench_sets")

# inner products: two maps and three strategies
cte("unit_queries", "SELECT id, list_transform(vec, lambda x: x / sqrt(list_inner_product(vec, vec))) AS vec FROM qvec", "qvec")
_maps = {
    "norm_completion": (65, "CASE WHEN i < 64 THEN vec[i + 1] / top ELSE sqrt(greatest(0, 1 - n2 / top / top)) END", "0"),
    "norm_powers": (67, "CASE WHEN i < 64 THEN vec[i + 1] / (top / 0.83::DOUBLE) ELSE pow(n2 / (top / 0.83::DOUBLE) / (top / 0.83::DOUBLE), pow(2, i - 64)) END", "0.5"),
}
_biased = [f"SELECT 'all' AS scheme, 'all' AS strategy, (SELECT count(*) FROM scaled) * (SELECT count(*) FROM qvec) AS pairs, {r4('sum(x * y) / (SELECT count(*) FROM scaled) / (SELECT count(*) FROM qvec)')} AS mean FROM (SELECT i, sum(vec[i + 1]) AS x FROM scaled, range(64) r(i) GROUP BY i) JOIN (SELECT i, sum(vec[i + 1]) AS y FROM qvec, range(64) r(i) GROUP BY i) USING (i)"]
for _m, (_d, _item, _tail) in _maps.items():
    cte(f"{_m}_items", f"SELECT id, i AS idx, floor(({_item}) * {SCALE})::BIGINT AS q FROM scaled_norm, range({_d}) r(i)", "scaled_norm")
    cte(f"{_m}_queries", f"SELECT id, i AS idx, floor(CASE WHEN i < 64 THEN vec[i + 1] ELSE {_tail} END * {SCALE})::BIGINT AS q FROM unit_queries, range({_d}) r(i)", "unit_queries")
    cte(f"{_m}_coef", signs(_d, 60, 11))
    cte(f"{_m}_qcodes", f"SELECT id AS query_id, table_id, code FROM ({codes(f'{_m}_queries', f'{_m}_coef', 6, 60)})", f"{_m}_queries", f"{_m}_coef")
    cte(f"{_m}_probes", f"SELECT query_id, table_id, i.id AS item_id FROM {_m}_qcodes JOIN ({codes(f'{_m}_items', f'{_m}_coef', 6, 60)}) i USING (table_id, code)", f"{_m}_qcodes", f"{_m}_items", f"{_m}_coef")
    cte(f"{_m}_first", f"SELECT query_id, item_id, min(rank) AS first_rank, count(*) AS freq FROM {_m}_probes JOIN (SELECT query_id, table_id, row_number() OVER (PARTITION BY query_id ORDER BY {u(3, 'query_id', 'table_id')}, table_id) AS rank FROM {_m}_qcodes) USING (query_id, table_id) GROUP BY ALL", f"{_m}_probes", f"{_m}_qcodes")
    cte(f"{_m}_kept", f"SELECT *, count(*) OVER (PARTITION BY query_id ORDER BY first_rank) - count(*) OVER (PARTITION BY query_id, first_rank) AS before, row_number() OVER (PARTITION BY query_id ORDER BY freq DESC, item_id) AS place FROM {_m}_first", f"{_m}_first")
    _mean = "round(avg(round(list_inner_product(q.vec, i.vec), 4)), 3) + 0.0"
    for _name, _if in (("vanilla", "before < 20"), ("top_frequency", "place <= 20"), ("hard_threshold", "freq >= 2")):
        _biased.append(f"SELECT '{_m}', '{_name}', count(*), {_mean} FROM {_m}_kept JOIN qvec q ON q.id = query_id JOIN scaled i ON i.id = item_id WHERE {_if}")
oracle("w10_strategies", " UNION ALL ".join(_biased), "scaled", "qvec", *[f"{m}_kept" for m in _maps])
cte("user_days", f"SELECT user_id * 1000 + date_diff('day', DATE '2024-01-01', ts::DATE) AS id, {u(17, 'event_type', 'hour(ts)')} % 64 AS idx, floor(sum(value) * {SCALE})::BIGINT AS q FROM events GROUP BY ALL")
cte("ud_arrive", f"SELECT table_id, code, id AS item_id, row_number() OVER (PARTITION BY table_id, code ORDER BY id % 1000, id) AS arrival FROM ({codes('user_days', 'coef3', 3, 30)})", "user_days", "coef3")
oracle("w11_arrivals", "SELECT table_id, code, (arrival - 1) % 32 AS slot, arg_max(item_id, arrival) AS item_id FROM ud_arrive GROUP BY ALL", "ud_arrive")
HTML = r"trim(regexp_replace(regexp_replace(regexp_replace(html, '<script.*?</script>|<style.*?</style>|<!--.*?-->', ' ', 'gs'), '<[^>]*>', ' ', 'g'), '[ \t\r\n]+', ' ', 'g'))"


def kind_minima(name: str, source: str) -> str:
    p = perm(4096, 1, 11).replace(u(11, "p", "idx"), u(11, "idx"))
    return f"SELECT '{name}' AS kind, id, count(*) AS full_bins, sum(val * (h + 1))::BIGINT AS checksum FROM (SELECT id, pos // 64 AS h, min(pos % 64) AS val FROM (SELECT DISTINCT id, {u(5, 'w')} % 4096 AS idx FROM (SELECT id, unnest({TOKENS}) AS w FROM ({source}))) JOIN ({p}) USING (idx) GROUP BY ALL) GROUP BY id"


oracle("w12_pages_and_turns", kind_minima("pages", f"SELECT page_id AS id, {HTML} AS text FROM pages") + " UNION ALL " + kind_minima("turns", "SELECT conv_id * 1000 + turn AS id, text FROM conversations"))

# surrounding operators
oracle("src_scan_counts", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")))
oracle("rel_filter_project", "SELECT p_partkey, p_size FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IS NOT NULL AND (p_name LIKE '%a%' OR p_size IN (7, 9))")
cte("cust", "SELECT c_custkey, c_nationkey FROM customer WHERE c_nationkey < 12")
cte("totals", "SELECT o_custkey AS c_custkey, count(*) AS n FROM orders GROUP BY ALL HAVING count(*) % 2 = 0")
for _name, _join in (("inner", "JOIN"), ("left", "LEFT JOIN"), ("full", "FULL JOIN"), ("semi", "SEMI JOIN"), ("anti", "ANTI JOIN")):
    oracle(f"rel_join_{_name}", f"SELECT * FROM cust {_join} totals USING (c_custkey)", "cust", "totals")
oracle("rel_range_join", "SELECT band, count(*) AS parts FROM part JOIN range(20) r(band) ON p_retailprice >= 900 + band * 60 AND p_retailprice < 950 + band * 60 GROUP BY band")
oracle("rel_asof_rehash", f"SELECT event_id, i AS iteration, max(t) AS last_t FROM (SELECT event_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS i FROM events) LEFT JOIN ({due(2, 0.1)} FROM range(1, 13) a(t)) ON fire_iter <= i GROUP BY event_id, i")
oracle("rel_interval_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000")
cte("sizes", "SELECT table_id, code, count(*) AS n FROM icodes GROUP BY ALL", "icodes")
oracle("rel_agg", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity::BIGINT)::BIGINT AS quantity, count(DISTINCT l_orderkey) AS orders FROM lineitem GROUP BY ALL")
oracle("rel_distinct", "SELECT DISTINCT p_brand, p_type FROM part")
oracle("rel_cube", "SELECT table_id, n, count(*) AS buckets FROM sizes GROUP BY CUBE (table_id, n)", "sizes")
oracle("rel_rollup", "SELECT table_id, n, count(*) AS buckets FROM sizes GROUP BY ROLLUP (table_id, n)", "sizes")
oracle("rel_grouping_sets", "SELECT table_id, n, count(*) AS buckets FROM sizes GROUP BY GROUPING SETS ((table_id), (n))", "sizes")
oracle("rel_win_rank", "SELECT p_partkey, rank() OVER o AS rk, dense_rank() OVER o AS drk, row_number() OVER t AS rn, ntile(4) OVER t AS quart FROM part WINDOW o AS (PARTITION BY p_brand ORDER BY p_size DESC), t AS (PARTITION BY p_brand ORDER BY p_size DESC, p_partkey)")
cte("daily", "SELECT event_type, date_diff('day', DATE '2024-01-01', ts::DATE)::INT AS day, count(*) AS n FROM events GROUP BY ALL")
oracle("rel_win_running", "SELECT event_type, day, sum(n) OVER (PARTITION BY event_type ORDER BY day ROWS UNBOUNDED PRECEDING)::BIGINT AS upto FROM daily", "daily")
oracle("rel_win_range", "SELECT event_type, day, sum(n) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN 3 PRECEDING AND CURRENT ROW)::BIGINT AS near FROM daily", "daily")
oracle("rel_win_laglead", "SELECT event_type, day, lag(n) OVER o AS before, lead(n) OVER o AS after FROM daily WINDOW o AS (PARTITION BY event_type ORDER BY day)", "daily")
oracle("rel_topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
oracle("rel_topk_group", "SELECT o_custkey, o_orderkey, rn FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 3")
cte("some_a", "SELECT query_id, item_id FROM topfreq", "topfreq")
cte("some_b", "SELECT query_id, item_id FROM freq WHERE freq >= 2", "freq")
for _name, _op in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT ALL")):
    oracle(f"rel_{_name}", f"SELECT * FROM some_a {_op} SELECT * FROM some_b", "some_a", "some_b")
cte("doc_tokens", f"SELECT doc_id, {TOKENS} AS t FROM documents")
oracle("fn_tokens", "SELECT doc_id, len(t) AS n, len(list_distinct(t)) AS kinds, list_min(t) AS first_token FROM doc_tokens WHERE len(t) > 0", "doc_tokens")
oracle("fn_shingles", "SELECT doc_id, count(DISTINCT s) AS kinds, min(s) AS first_shingle FROM (SELECT doc_id, array_to_string(t[i:i + 2], ' ') AS s FROM doc_tokens, LATERAL (SELECT unnest(range(1, len(t) - 1)) AS i)) GROUP BY doc_id", "doc_tokens")
oracle("fn_html_text", f"SELECT page_id, md5({HTML}) AS digest FROM pages")
oracle("fn_dates", "SELECT year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, count(*) AS n, max(day(o_orderdate) - 1)::INT AS last_day FROM orders GROUP BY ALL")
oracle("fn_vector_math", f"SELECT q.id, {r4('list_inner_product(q.vec, i.vec)')} AS dot, {r4('sqrt(list_inner_product(q.vec, q.vec))')} AS norm, {r4('list_cosine_similarity(q.vec, i.vec)')} AS cos, {r4('list_distance(q.vec, i.vec)')} AS dist FROM qvec q JOIN ivec i ON i.id = q.target_id", "qvec", "ivec")
oracle("fn_jaccard", f"SELECT a.doc_id, {r4('len(list_intersect(a.t, b.t)) / nullif(len(list_distinct(list_concat(a.t, b.t))), 0)::DOUBLE')} AS jaccard FROM (SELECT doc_id, list_distinct(t) AS t FROM doc_tokens) a JOIN (SELECT doc_id, list_distinct(t) AS t FROM doc_tokens) b ON b.doc_id = a.doc_id + 1", "doc_tokens")
oracle("fn_array", f"SELECT id, {r4('sum(val)')} AS total, {r4('max(val)')} AS top, count(*) FILTER (val > 0)::INT AS positive FROM items GROUP BY id", "items")
oracle("fn_map", "SELECT user_id, count(DISTINCT event_type)::INT AS kinds, min(event_type) AS least, count(*) AS n FROM events GROUP BY user_id")
oracle("fn_json", "SELECT event_type, sum(CAST(json_extract(props, '$.k') AS BIGINT))::BIGINT AS total, max(CAST(json_extract(props, '$.k') AS BIGINT)) AS most FROM events GROUP BY event_type")
oracle("st_tumbling", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
oracle("st_sliding", "SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts) - k * INTERVAL 6 HOUR, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, range(4) r(k) GROUP BY ALL")
oracle("st_session", "SELECT strftime(make_timestamp(min(us)), '%Y-%m-%d %H:%M:%S.%f') AS start, user_id, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY us, event_id) AS s FROM (SELECT user_id, event_id, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 1800000000 THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
oracle("udf_srp_equals_sql", "SELECT * FROM icodes", "icodes")
oracle("udaf_vector_mean", f"SELECT label, idx, {r4('avg(val)')} AS v FROM items JOIN embeddings ON vec_id = id GROUP BY ALL", "items")
oracle("udtf_probe_sequence", f"SELECT c_custkey AS id, attempt, {u(23, 'c_custkey % 60', 'attempt')} % 60 AS target FROM customer, range(1, 17) b(attempt)")
