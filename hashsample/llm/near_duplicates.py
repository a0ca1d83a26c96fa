"""Near-duplicate documents by a chosen-path set similarity join.

Every document's word shingles give a set and a vector of minwise tokens.
Documents with equal sets (by 128 bits over the whole set) become one. Each of
several independent trees then branches: at a node, hashing the path selects a
few of the token positions, about 1/threshold of them and one at least, and a
document goes to the child named by its token there. Similar sets agree on a
token as often as they are similar, so some tree soon has them in one small
node. A node of up to ``BIG`` members branches on inside the task that holds
it; a larger one branches in Spark, so no task holds a hot node.

Leaves compare token vectors, and pairs that agree in nearly as many as the
threshold asks (by ``MARGIN``, over four standard errors) gather documents into
clusters, so a document's text travels once, to its cluster, and not to each of
its nodes. All full sets of a cluster are compared. A cluster of over ``CHUNK``
members is first compared in chunks that share its leaders, the members of
least hash, which links nearly all of a tight group. That only saves work:
where members of one leaf still agree in enough tokens and are in different
components, their full sets are compared too, in salted pairs of blocks if they
are many. So no candidate pair of the trees is left out.

Links are forests inside groups, never all pairs, and their components are
found over all groups.

Results are defined for every input: null or empty text has no set and links
with nothing; a null doc_id links with nothing and stays; repeated rows get
equal results; other columns are not read; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hashsample.session import shared_folder, shuffle_width

from .blocks import U64, PrefixHash, Words, blocks, mix64, segments, utf8
from .components import components, forest

TOKENS = 64
NODE, BIG, LEVELS = 64, 4096, 3
CHUNK, CHUNK_SHINGLES, LEADERS = 256, 1 << 19, 16
BLOCK, BLOCK_SHINGLES = 1024, 1 << 19
MARGIN = 0.2
_SALTS = mix64(np.arange(1, TOKENS + 1, dtype=U64) * U64(0x9E3779B97F4A7C15)) | U64(1)


def shingle_sets(buf: np.ndarray, off: np.ndarray, shingle: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of a block's documents, and offsets; with fewer words, the whole sequence is one shingle."""
    w = Words(buf, off, lower=True)
    n = len(w.code)
    prefix = PrefixHash(w.code)
    all_ = prefix.of(np.arange(n), np.minimum(np.arange(n) + shingle, np.repeat(w.first[1:], w.count)))
    out = []
    for a, c in zip(w.first[:-1].tolist(), w.count.tolist()):
        out.append(np.unique(all_[a : a + max(1, c - shingle + 1)]) if c else all_[:0])
    return np.concatenate(out) if out else all_, np.concatenate([[0], np.cumsum([len(x) for x in out])]).astype(np.int64)


def minwise(sets: np.ndarray, off: np.ndarray) -> np.ndarray:
    """(documents, TOKENS) least scrambled shingles; rows of empty sets are meaningless."""
    full = np.flatnonzero(np.diff(off))
    out = np.zeros((len(off) - 1, TOKENS), U64)
    if len(full):
        at = off[full]
        for k in range(TOKENS):
            x = sets * _SALTS[k]
            x ^= x >> U64(29)
            x *= U64(0xBF58476D1CE4E5B9)
            out[full, k] = np.minimum.reduceat(x, at)
    return out


FEATURES = "doc_id long, n_shingles long, h1 long, h2 long, tokens binary"
_FEATURES = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("h1", pa.int64()), ("h2", pa.int64()), ("tokens", pa.binary())])


def _features(shingle: int):
    def run(batches):
        for buf, off, (ids,) in blocks(batches, ["doc_id"]):
            sets, at = shingle_sets(buf, off, shingle)
            size = np.diff(at)
            tokens = (minwise(sets, at) >> U64(32)).astype(np.uint32)
            h = []
            for salt in (0xD1B54A32D192ED03, 0xABC98388FB8FAC03):
                total = np.concatenate([np.zeros(1, U64), np.cumsum(mix64(sets ^ U64(salt)))])
                h.append(mix64((total[at[1:]] - total[at[:-1]]) ^ size.astype(U64)).view(np.int64))
            yield pa.record_batch([ids, pa.array(size, pa.int64()), pa.array(h[0]), pa.array(h[1]), pa.array([t.tobytes() for t in tokens], pa.binary())], schema=_FEATURES)

    return run


def _children(node: np.ndarray, tokens: np.ndarray, threshold: float):
    """(row, child) for the positions that each node's path selects."""
    draw = mix64(node[:, None] ^ _SALTS[None, :])
    chosen = draw < U64(int(2**64 / (threshold * TOKENS)))
    chosen[np.arange(len(node)), draw.argmin(1)] = True
    row, pos = np.nonzero(chosen)
    return row, mix64(mix64(node[row] + _SALTS[pos]) ^ tokens[row, pos].astype(U64))


MEMBERS = "node long, rep long"
_MEMBERS = pa.schema([("node", pa.int64()), ("rep", pa.int64())])


def _tokens_of(column) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint32).reshape(-1, TOKENS)


def _roots(trees: int, threshold: float):
    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            rep, tokens = b.column(0).to_numpy(zero_copy_only=False), _tokens_of(b.column(1))
            for t in range(trees):
                row, child = _children(np.full(len(rep), mix64(np.array([t + 1], U64))[0]), tokens, threshold)
                yield pa.record_batch([pa.array(child.view(np.int64)), pa.array(rep[row])], schema=_MEMBERS)

    return run


def _branches(threshold: float):
    def run(batches):
        for b in batches:
            if b.num_rows:
                rep, tokens, node = b.column(0).to_numpy(zero_copy_only=False), _tokens_of(b.column(1)), b.column(2).to_numpy(zero_copy_only=False).view(U64)
                row, child = _children(node, tokens, threshold)
                yield pa.record_batch([pa.array(child.view(np.int64)), pa.array(rep[row])], schema=_MEMBERS)

    return run


def linked(sets: list[np.ndarray], percent: int) -> np.ndarray:
    """Root (least row) of every one of some sets; sets link with 100 * intersection >= percent * union."""
    m = len(sets)
    tokens = np.concatenate(sets)
    owner = np.repeat(np.arange(m, dtype=U64), [len(s) for s in sets])
    o = np.argsort(tokens, kind="stable")
    cuts = segments(tokens[o])
    if m > 64:
        return least_labels(_links_of_many(owner[o].astype(np.int64), cuts, np.array([len(s) for s in sets], np.float32), percent))
    masks = np.bitwise_or.reduceat(U64(1) << owner[o], cuts[:-1])
    masks, counts = np.unique(masks, return_counts=True)
    has = ((masks[:, None] >> np.arange(m, dtype=U64)) & U64(1)).astype(np.float64)
    both = (has * counts[:, None]).T @ has
    size = np.diag(both)
    link = 100 * both >= percent * (size[:, None] + size[None, :] - both)
    return least_labels(link)


def _links_of_many(owner: np.ndarray, cuts: np.ndarray, size: np.ndarray, percent: int, step: int = 1024) -> np.ndarray:
    """Links of sets from the owners of each token, tokens apart by ``cuts``; counts under 2**24 are exact in single precision."""
    m, n = len(size), np.diff(cuts)
    both = np.zeros((m, m), np.float32)
    shared = np.flatnonzero(n > 1)
    for i in range(0, len(shared), step):
        some = shared[i : i + step]
        has = np.zeros((len(some), m), np.float32)
        at = np.repeat(cuts[some] - np.concatenate([[0], np.cumsum(n[some])[:-1]]), n[some]) + np.arange(n[some].sum())
        has[np.repeat(np.arange(len(some)), n[some]), owner[at]] = 1
        both += has.T @ has
    link = np.empty((m, m), bool)
    for k in range(m):  # by row: whole matrices of doubles would take much memory
        b = both[k].astype(np.int64)
        link[k] = 100 * b >= percent * ((size[k] + size).astype(np.int64) - b)
    link[np.arange(m), np.arange(m)] = True
    return link


def least_labels(link: np.ndarray) -> np.ndarray:
    m = len(link)
    root = np.arange(m)
    while True:
        low = np.where(link, root[None, :], m).min(1)
        low = np.minimum(low, low[low])
        if (low == root).all():
            return root
        root = low


EDGES = "a long, b long"
_EDGES = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def whole_groups(batches, most: int = 4096):
    """Tables of whole groups of rows that come sorted by their first column, of about ``most`` rows and of one group at least."""
    held, n = [], 0
    for b in batches:
        while b.num_rows:
            key = b.column(0).to_numpy(zero_copy_only=False)
            if held and n >= most:
                same = int(np.searchsorted(key, held[-1].column(0)[-1].as_py(), "right"))
                if same < b.num_rows:
                    yield pa.Table.from_batches([*held, b.slice(0, same)]).combine_chunks()
                    held, n, b = [], 0, b.slice(same)
                    continue
            some = b if n + b.num_rows <= most or n >= most else b.slice(0, most - n)
            held.append(some)
            n += some.num_rows
            b = b.slice(some.num_rows)
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def _groups(table: pa.Table):
    """(column arrays, places where groups start, and the end) without repeated members of a group."""
    columns = [table.column(k) for k in range(table.num_columns)]
    key, rep = (c.to_numpy() for c in columns[:2])
    o = np.lexsort((rep, key))
    once = np.ones(len(o), bool)
    once[1:] = (key[o][1:] != key[o][:-1]) | (rep[o][1:] != rep[o][:-1])
    o = o[once]
    return key[o], rep[o], [c.take(pa.array(o)) for c in columns[2:]], segments(key[o])


def agreeing(tokens: np.ndarray, least: float) -> np.ndarray:
    """Least row of the component of each row, where rows link that agree in a share of ``least`` tokens at least."""
    m = len(tokens)
    if m <= NODE:
        return least_labels((tokens[:, None, :] == tokens[None, :, :]).mean(2) >= least)
    root, open_, wanted = np.arange(m), np.arange(m), least * TOKENS
    while len(open_):
        first, todo, open_ = open_[0], open_[:1], open_[1:]
        while len(todo) and len(open_):
            # few at first: a member of a tight group finds nearly all others
            step = max(1, min(64, (1 << 22) // (TOKENS * len(open_)))) if len(todo) > 1 else 1
            now, todo = todo[:step], todo[step:]
            hit = ((tokens[now][:, None, :] == tokens[open_][None, :, :]).sum(2) >= wanted).any(0)
            root[open_[hit]] = first
            todo, open_ = np.concatenate([todo, open_[hit]]), open_[~hit]
    return root


def leaves(node: int, tokens: np.ndarray, threshold: float, depth: int):
    """Rows of the leaves of two members or more under a node of some depth; equal leaves once."""
    todo, seen = [(np.array([node], np.int64).view(U64)[0], np.arange(len(tokens)), depth)], set()
    while todo:
        at, rows, depth = todo.pop()
        if len(rows) <= NODE or depth >= LEVELS:
            if (name := rows.tobytes()) not in seen:
                seen.add(name)
                yield rows
            continue
        row, child = _children(np.full(len(rows), at, U64), tokens[rows], threshold)
        o = np.argsort(child, kind="stable")
        cuts = segments(child[o])
        todo += [(child[o[a]], np.sort(rows[row[o[a:b]]]), depth + 1) for a, b in zip(cuts[:-1], cuts[1:]) if b - a > 1]


def _edges_of(found: list):
    if found:
        u, v = forest(*(np.concatenate(x) for x in zip(*found)))
        yield pa.record_batch([pa.array(u, pa.int64()), pa.array(v, pa.int64())], schema=_EDGES)


def _estimated(least: float, threshold: float):
    """Rows (node, rep, depth, tokens) come sorted by node: links of members that seem similar."""

    def run(batches):
        for table in whole_groups(batches):
            node, rep, (depth, tokens), cuts = _groups(table)
            depth, t, size, found = depth.to_numpy(), _tokens_of(tokens), np.diff(cuts), []
            for n in range(2, 9):  # the many least nodes at once
                at = cuts[:-1][size == n]
                if len(at):
                    for i, j in zip(*np.triu_indices(n, 1)):
                        like = (t[at + i] == t[at + j]).mean(1) >= least
                        found.append((rep[at[like] + i], rep[at[like] + j]))
            for a, b in zip(cuts[:-1][size > 8].tolist(), cuts[1:][size > 8].tolist()):
                for rows in leaves(node[a], t[a:b], threshold, int(depth[a])):
                    root = agreeing(t[a:b][rows], least)
                    found.append((rep[a:b][rows], rep[a:b][rows][root]))
            yield from _edges_of(found)

    return run


def _exact(shingle: int, percent: int):
    """Rows (node, rep, text) come sorted by node: links of members whose full sets are similar enough."""

    def run(batches):
        for table in whole_groups(batches, 1024):
            _, rep, (text,), cuts = _groups(table)
            found = []
            for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
                if b - a > 1:
                    sets, at = shingle_sets(*utf8(text.slice(a, b - a)), shingle)
                    root = linked([sets[i:j] for i, j in zip(at[:-1], at[1:])], percent)
                    found.append((rep[a:b], rep[a:b][root]))
            yield from _edges_of(found)

    return run


def _apart(least: float, threshold: float):
    """Rows (node, rep, depth, tokens, component) come sorted by node: (leaf, rep) of members that agree in enough tokens with one of another component."""

    def meeting(t, c):
        meets = np.zeros(len(t), bool)
        if (c == c[0]).all():
            return meets
        by_place = np.ascontiguousarray(t.T)
        for i in range(0, len(t), 256):
            agree = np.zeros((len(t[i : i + 256]), len(t)), np.uint8)
            for own, all_ in zip(by_place[:, i : i + 256], by_place):
                agree += own[:, None] == all_[None, :]
            meets[i : i + 256] = ((agree >= least * TOKENS) & (c[i : i + 256, None] != c[None, :])).any(1)
        return meets

    def run(batches):
        for table in whole_groups(batches):
            node, rep, (depth, tokens, component), cuts = _groups(table)
            depth, t, c = depth.to_numpy(), _tokens_of(tokens), component.to_numpy()
            for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
                for rows in leaves(node[a], t[a:b], threshold, int(depth[a])):
                    met = rows[meeting(t[a:b][rows], c[a:b][rows])]
                    if len(met):
                        name = mix64(rep[a:b][rows].view(U64)).sum(dtype=U64)
                        yield pa.record_batch([pa.array(np.full(len(met), name, U64).view(np.int64)), pa.array(rep[a:b][met])], schema=_MEMBERS)

    return run


def _in_chunks(groups: DataFrame) -> DataFrame:
    """(node, rep) of chunks of large groups (node, rep, n, size), which share their members of least hash."""
    by_hash = F.struct(F.xxhash64("rep").alias("h"), F.col("rep").alias("rep"))
    # least members without sorting a group: salted, so that no task ranks a hot one
    salted = Window.partitionBy("node", "salt").orderBy("h")
    first = groups.select("node", "n", "size", by_hash.alias("h"), F.pmod(F.xxhash64("rep", F.lit(5)), F.ceil(F.col("n") / BIG)).alias("salt"))
    some = first.withColumn("place", F.row_number().over(salted)).where(F.col("place") <= LEADERS)
    lead = some.withColumn("place", F.row_number().over(Window.partitionBy("node").orderBy("h"))).where(F.col("place") <= LEADERS).select("node", F.col("h.rep").alias("rep"), "n", "size")
    chunks = F.least(F.greatest(F.ceil(F.col("n") / (CHUNK - LEADERS)), F.ceil(F.col("size") / CHUNK_SHINGLES)), F.ceil(F.col("n") / LEADERS)).cast("long")
    parts = groups.select(F.xxhash64("node", F.pmod(F.xxhash64("rep", F.lit(7)), chunks)).alias("node"), "rep")
    shared = lead.select("node", "rep", F.explode(F.sequence(F.lit(0).cast("long"), chunks - 1)).alias("c")).select(F.xxhash64("node", "c").alias("node"), "rep")
    return parts.unionByName(shared)


def _paired(groups: DataFrame) -> DataFrame:
    """(node, rep, component) of pairs of blocks of groups (node, rep, component, n_shingles): any two members of different components share one.

    All but a group's greatest component are cut into blocks, and so is the
    whole group; each block of the former meets each of the latter.
    """
    kinds = groups.groupBy("node", "component").agg(F.count("*").alias("n"), F.sum("n_shingles").alias("size"))
    great = kinds.groupBy("node").agg(F.max_by("component", F.struct("n", "component")).alias("great"), F.sum("n").alias("n"), F.sum("size").alias("size"), F.max("n").alias("most"), F.max_by("size", F.struct("n", "component")).alias("most_size"))
    parts = lambda n, size: F.least(F.greatest(F.ceil(n / BLOCK), F.ceil(size / BLOCK_SHINGLES), F.lit(1)), n).cast("long")
    great = great.where("n > most").select("node", "great", parts(F.col("n"), F.col("size")).alias("whole"), parts(F.col("n") - F.col("most"), F.col("size") - F.col("most_size")).alias("rest"))
    g = groups.join(great, "node")
    place = lambda salt, of: F.pmod(F.xxhash64("rep", F.lit(salt)), F.col(of))
    up_to = lambda of: F.explode(F.sequence(F.lit(0).cast("long"), F.col(of) - 1))
    of_whole = g.select("node", "rep", "component", up_to("rest").alias("i"), place(11, "whole").alias("j"))
    of_rest = g.where("component <> great").select("node", "rep", "component", place(12, "rest").alias("i"), up_to("whole").alias("j"))
    return of_whole.unionByName(of_rest).select(F.xxhash64("node", "i", "j").alias("node"), "rep", "component")


def candidate_nodes(reps: DataFrame, threshold: float, trees: int) -> tuple[DataFrame, DataFrame | None]:
    """(node, rep, depth) of nodes of 2 to ``BIG`` members, equal ones once, and of those still larger on the last level (None where there are none)."""
    level = reps.select("rep", "tokens").mapInArrow(_roots(trees, threshold), MEMBERS).checkpoint()
    fit, large = None, None
    for depth in range(1, LEVELS + 1):
        sizes = level.groupBy("node").agg(F.count("*").alias("n"), F.sum(F.xxhash64("rep").cast("decimal(38,0)")).alias("who")).where("n > 1")
        # trees often make the same node: once is enough
        once = sizes.groupBy("n", "who").agg(F.min("node").alias("node")).select("node", "n")
        found = level.join(once, "node").withColumn("depth", F.lit(depth)).checkpoint()
        some = found.where(F.col("n") <= BIG).select("node", "rep", "depth")
        fit = some if fit is None else fit.unionByName(some)
        large = found.where(F.col("n") > BIG)
        if large.isEmpty():
            return fit, None
        if depth < LEVELS:
            level = large.select("node", "rep").join(reps, "rep").select("rep", "tokens", "node").mapInArrow(_branches(threshold), MEMBERS).checkpoint()
    return fit, large.select("node", "rep", "n")


FILTER_BITS = 1 << 23  # a bitmap of 1 MB whatever the input


def _bitmap(batches):
    bits = np.zeros(FILTER_BITS, bool)
    for b in batches:
        bits[b.column(0).to_numpy(zero_copy_only=False)] = True
    yield pa.record_batch([pa.array([np.packbits(bits).tobytes()], pa.binary())], names=["bits"])


def mostly_in(texts: DataFrame, ids: DataFrame) -> DataFrame:
    """``texts`` without most documents that are not among ``ids``, by a bitmap of fixed size, so that few whole texts are shuffled to be joined."""
    place = lambda c: F.pmod(F.xxhash64(c), F.lit(FILTER_BITS)).cast("long")
    parts = ids.select(place(F.col("rep")).alias("p")).repartition(8).mapInArrow(_bitmap, "bits binary").collect()
    bits = texts.sparkSession.sparkContext.broadcast(np.bitwise_or.reduce([np.frombuffer(r.bits, np.uint8) for r in parts]) if parts else np.zeros(FILTER_BITS // 8, np.uint8))

    def run(batches):
        for b in batches:
            p = b.column(2).to_numpy(zero_copy_only=False)
            yield b.select([0, 1]).filter(pa.array((bits.value[p >> 3] >> (7 - (p & 7)).astype(np.uint8)) & 1 == 1))

    return texts.where("doc_id is not null").select("doc_id", "text", place(F.col("doc_id")).alias("p")).mapInArrow(run, "doc_id long, text string")


def near_duplicates(docs: DataFrame, shingle: int = 5, percent: int = 80, trees: int = 8) -> DataFrame:
    """Per row of ``docs``: doc_id, n_shingles, component_id (least doc_id reachable over links), kept."""
    spark = docs.sparkSession
    shared_folder(spark)
    width, threshold = shuffle_width(spark), percent / 100
    least = threshold - MARGIN
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    features = texts.mapInArrow(_features(shingle), FEATURES).checkpoint()
    whole = features.where("n_shingles > 0 and doc_id is not null")
    reps = whole.groupBy("n_shingles", "h1", "h2").agg(F.min("doc_id").alias("rep"), F.first("tokens").alias("tokens")).checkpoint()
    sizes = reps.select("rep", "n_shingles")
    by_node = lambda rows: rows.repartition(width, "node").sortWithinPartitions("node")

    def verified(groups: DataFrame) -> DataFrame:
        groups = groups.distinct().checkpoint()
        some = mostly_in(texts, groups)
        held = some.join(groups, some.doc_id == groups.rep).select("node", "rep", "text")
        return by_node(held).mapInArrow(_exact(shingle, percent), EDGES).checkpoint()

    fit, large = candidate_nodes(reps, threshold, trees)
    # a node too large for a task is taken in chunks here, and in pairs of blocks below
    nodes = fit if large is None else fit.unionByName(_in_chunks(large.withColumn("size", F.lit(0))).withColumn("depth", F.lit(LEVELS)))
    held = nodes.join(reps.select("rep", "tokens"), "rep").select("node", "rep", "depth", "tokens")
    # cut here, or the next stage would keep two Python workers a task
    seem = by_node(held).mapInArrow(_estimated(least, threshold), EDGES).checkpoint()
    near = components(seem).select(F.col("component").alias("node"), F.col("id").alias("rep"))
    member = near.join(sizes, "rep").checkpoint()
    sized = member.groupBy("node").agg(F.count("*").alias("n"), F.sum("n_shingles").alias("size"))
    hot = sized.where((F.col("n") > CHUNK) | ((F.col("n") > 2) & (F.col("size") > CHUNK_SHINGLES))).checkpoint()
    unsettled = large is not None or not hot.isEmpty()
    groups = member.select("node", "rep")
    if unsettled:
        in_hot = member.join(hot, "node").checkpoint()
        groups = member.join(hot, "node", "left_anti").select("node", "rep").unionByName(_in_chunks(in_hot))
    edges = verified(groups)
    found = components(edges)
    if unsettled:
        known = lambda rows: rows.join(found, F.col("rep") == F.col("id"), "left").withColumn("component", F.coalesce("component", "rep")).drop("id")
        mixed = lambda rows: rows.groupBy("node").agg(F.min("component").alias("x"), F.max("component").alias("y")).where("x < y").select("node")
        asked = known(fit.join(in_hot.select("rep"), "rep", "left_semi"))
        asked = asked.join(mixed(asked), "node", "left_semi")
        if large is not None:
            # every member of such a node, whatever its cluster
            asked = asked.unionByName(_paired(known(large.select("node", "rep").withColumn("n_shingles", F.lit(0)))).withColumn("depth", F.lit(LEVELS)).select(*asked.columns))
        held = asked.join(reps.select("rep", "tokens"), "rep").select("node", "rep", "depth", "tokens", "component")
        apart = by_node(held).mapInArrow(_apart(least, threshold), MEMBERS).distinct().checkpoint()
        if not apart.isEmpty():
            # leaves overlap much: those with a common member are compared as one
            group = components(apart.join(apart.groupBy("node").agg(F.min("rep").alias("a")), "node").select("a", F.col("rep").alias("b")))
            group = group.select(F.col("component").alias("node"), F.col("id").alias("rep"))
            found = components(edges.unionByName(verified(_paired(known(group).join(sizes, "rep")).select("node", "rep"))))
    named = reps.select("n_shingles", "h1", "h2", "rep").join(found, F.col("rep") == F.col("id"), "left").select("n_shingles", "h1", "h2", F.coalesce("component", "rep").alias("component"))
    out = features.select("doc_id", "n_shingles", "h1", "h2").join(named, ["n_shingles", "h1", "h2"], "left")
    out = out.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id")).alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
