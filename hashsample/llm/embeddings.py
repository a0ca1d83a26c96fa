"""Embedding near-duplicates over navigable small-world graphs, one hierarchy a shard.

Equal vectors (all bits) become one with a count. They are dealt by hash to
shards of bounded size. A shard's task builds a hierarchy of nested random
layers, each a proximity graph, top down and in batches: a vector finds its
neighbours with a beam search from where the layer above leads, keeps diverse
ones, and is linked back. The beam widens until an audit passes, in which noisy
copies of sampled members, at the threshold cosine, must find their members. The
hierarchy goes to the shared folder. Every task then maps every shard's in turn
and asks it for its own vectors, so vectors are not shuffled once a shard. A query whose
whole beam lies above the threshold is compared with the whole shard by blocked
products, so no group is cut. Pairs count only if their cosine in double precision reaches the threshold.

Tasks keep counts and forests of links, never pairs of more than one step.
Results are defined for every input: a vector that is null, zero, or holds a null
or non-finite component links with nothing; vectors of different lengths link
with nothing of another length; a null vec_id links with nothing; a repeated id
counts once among equal vectors, and unequal vectors of one id are vectors of
their own; other columns are not read; an empty table gives no rows.
"""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hashsample.session import shared_folder, shuffle_width

from .blocks import U64, mix64
from .components import components
from .language_model import save
from .warc import local_path

SHARD_ROWS, LEAST_SHARDS = 200_000, 8
DEGREE, BEAM, WIDEST, RATIO = 16, 32, 1024, 16
BATCH = 256
QUERIES, PAIRS = 50_000, 1 << 21  # queries that a task holds, pairs that a step compares


class Layer:
    """A proximity graph over the first ``n`` vectors, -1 where a vertex has fewer neighbours."""

    def __init__(self, n: int, degree: int):
        self.near = np.full((n, degree), -1, np.int32)
        self.like = np.full((n, degree), -2.0, np.float32)


def beam_search(vectors: np.ndarray, near: np.ndarray, queries: np.ndarray, entry: np.ndarray, beam: int, size: int):
    """(ids, similarities) of each query's beam, best first; -1 where it has fewer. Queries step together."""
    b = len(queries)
    ids = np.full((b, beam), -1, np.int32)
    sims = np.full((b, beam), -2.0, np.float32)
    ids[:, 0] = entry
    sims[:, 0] = np.einsum("bd,bd->b", vectors[entry], queries)
    open_ = np.zeros((b, beam), bool)
    open_[:, 0] = True
    seen = np.zeros((b, size), bool)
    seen[np.arange(b), entry] = True
    act = np.arange(b)
    while len(act):
        pick = np.where(open_[act], sims[act], -3.0).argmax(1)
        live = open_[act, pick]
        act, pick = act[live], pick[live]
        if not len(act):
            break
        open_[act, pick] = False
        nb = near[ids[act, pick]]
        ok = nb >= 0
        safe = np.where(ok, nb, 0)
        ok &= ~seen[act[:, None], safe]
        r, c = np.nonzero(ok)
        seen[act[r], nb[r, c]] = True
        s = np.full(nb.shape, -2.0, np.float32)
        s[r, c] = np.einsum("nd,nd->n", vectors[nb[r, c]], queries[act[r]])
        all_s = np.concatenate([sims[act], s], 1)
        top = np.argpartition(-all_s, beam - 1, 1)[:, :beam]
        row = np.arange(len(act))[:, None]
        sims[act] = all_s[row, top]
        ids[act] = np.concatenate([ids[act], np.where(ok, nb, -1)], 1)[row, top]
        open_[act] = np.concatenate([open_[act], ok], 1)[row, top]
    o = np.argsort(-sims, 1, kind="stable")
    row = np.arange(b)[:, None]
    return ids[row, o], sims[row, o]


def _diverse(vectors: np.ndarray, ids: np.ndarray, sims: np.ndarray, keep: int):
    """Of each row's candidates, best first, those nearer to the row than to any kept before; filled up with the best others."""
    safe = np.maximum(ids, 0)
    v = vectors[safe]
    among = np.einsum("bid,bjd->bij", v, v)
    kept = np.zeros(ids.shape, bool)
    closest = np.full(ids.shape, -2.0, np.float32)
    for k in range(ids.shape[1]):
        take = (ids[:, k] >= 0) & (sims[:, k] > closest[:, k]) & (kept.sum(1) < keep)
        kept[:, k] = take
        closest = np.where(take[:, None], np.maximum(closest, among[:, k]), closest)
    rank = np.where(ids >= 0, np.where(kept, 0, 1), 2) * ids.shape[1] + np.arange(ids.shape[1])
    o = np.argsort(rank, 1)[:, :keep]
    row = np.arange(len(ids))[:, None]
    return ids[row, o], sims[row, o]


class SmallWorld:
    """Hierarchy over unit vectors, which come in random order."""

    def __init__(self, vectors: np.ndarray):
        self.vectors = np.ascontiguousarray(vectors, np.float32)
        n = len(vectors)
        sizes = [n]
        while sizes[-1] > 4 * RATIO:
            sizes.append(sizes[-1] // RATIO)
        self.layers: list[Layer] = []
        for m in reversed(sizes):
            self._build(m)

    def _entries(self, queries: np.ndarray, layers: list[Layer]) -> np.ndarray:
        at = np.zeros(len(queries), np.int64)
        for layer in layers:
            ids, _ = beam_search(self.vectors, layer.near, queries, at, 4, len(layer.near))
            at = ids[:, 0].astype(np.int64)
        return at

    def _build(self, m: int) -> None:
        layer = Layer(m, 2 * DEGREE)
        above = list(self.layers)
        done = min(m, 2 * DEGREE)
        s = self.vectors[:done] @ self.vectors[:done].T
        np.fill_diagonal(s, -2.0)
        o = np.argsort(-s, 1)[:, : done - 1]
        layer.near[:done, : done - 1] = o
        layer.like[:done, : done - 1] = np.take_along_axis(s, o, 1)
        while done < m:
            end = min(m, done + min(BATCH, max(16, done // 2)))
            q = self.vectors[done:end]
            entry = np.minimum(self._entries(q, above), done - 1)
            ids, sims = beam_search(self.vectors, layer.near, q, entry, BEAM, end)
            mutual = q @ q.T
            np.fill_diagonal(mutual, -2.0)
            few = min(8, len(q) - 1)
            if few:
                o = np.argpartition(-mutual, few - 1, 1)[:, :few]
                ids = np.concatenate([ids, (o + done).astype(np.int32)], 1)
                sims = np.concatenate([sims, np.take_along_axis(mutual, o, 1)], 1)
                o = np.argsort(-sims, 1, kind="stable")
                ids, sims = np.take_along_axis(ids, o, 1), np.take_along_axis(sims, o, 1)
            ids, sims = _diverse(self.vectors, ids, sims, DEGREE)
            layer.near[done:end, : ids.shape[1]], layer.like[done:end, : ids.shape[1]] = ids, np.where(ids >= 0, sims, -2.0)
            self._link_back(layer, np.repeat(np.arange(done, end), ids.shape[1]), ids.ravel(), sims.ravel())
            done = end
        self.layers.append(layer)

    @staticmethod
    def _link_back(layer: Layer, new: np.ndarray, to: np.ndarray, sims: np.ndarray) -> None:
        """Each linked vertex keeps its best neighbours, old and new."""
        ok = to >= 0
        new, to, sims = new[ok], to[ok], sims[ok]
        touched = np.unique(to)
        width = layer.near.shape[1]
        owner = np.concatenate([np.repeat(touched, width), to])
        other = np.concatenate([layer.near[touched].ravel(), new.astype(np.int32)])
        like = np.concatenate([layer.like[touched].ravel(), sims])
        ok = other >= 0
        owner, other, like = owner[ok], other[ok], like[ok]
        o = np.lexsort((-like, other, owner))
        twice = np.zeros(len(o), bool)
        twice[1:] = (owner[o][1:] == owner[o][:-1]) & (other[o][1:] == other[o][:-1])
        o = o[~twice]
        o = o[np.lexsort((-like[o], owner[o]))]
        first = np.searchsorted(owner[o], touched)
        place = np.arange(len(o)) - np.repeat(first, np.diff(np.append(first, len(o))))
        o, place = o[place < width], place[place < width]
        layer.near[touched], layer.like[touched] = -1, -2.0
        layer.near[owner[o], place], layer.like[owner[o], place] = other[o], like[o]

    def search(self, queries: np.ndarray, beam: int):
        return beam_search(self.vectors, self.layers[-1].near, queries, self._entries(queries, self.layers[:-1]), beam, len(self.vectors))

    def whole(self, beam: int) -> bool:
        """Whether blocked products of the whole shard cost less than a search with a widened beam."""
        n = len(self.vectors)
        return beam >= min(n, WIDEST) or (beam > BEAM and n <= 64 * beam)

    def audited_beam(self, threshold: float, wanted: float, sample: int = 256, seed: int = 5) -> tuple[int, float]:
        """(beam, recall): the least beam, doubling, at which noisy copies find their members; the whole shard at worst."""
        r = np.random.default_rng(seed)
        n, d = self.vectors.shape
        at = r.choice(n, min(n, sample), replace=False)
        noise = r.standard_normal((len(at), d)).astype(np.float32)
        v = self.vectors[at]
        noise -= np.einsum("nd,nd->n", noise, v)[:, None] * v
        noise /= np.maximum(np.linalg.norm(noise, axis=1, keepdims=True), 1e-12)
        probe = threshold * v + np.float32(np.sqrt(1 - threshold**2)) * noise
        beam, recall = BEAM, 1.0
        while not self.whole(beam):
            ids, _ = self.search(probe, beam)
            recall = float((ids == at[:, None]).any(1).mean())
            if recall >= wanted:
                return beam, recall
            beam *= 2
        return max(beam, 1), 1.0

    def matches(self, queries: np.ndarray, threshold: float, beam: int):
        """(query, member) pairs of at least about the threshold, in steps; (queries, None) for those to compare with the whole shard."""
        todo, n, low = np.arange(len(queries)), len(self.vectors), np.float32(threshold - 1e-5)
        while len(todo):
            if self.whole(beam):
                step = max(1, PAIRS // n)
                yield from ((todo[i : i + step], None) for i in range(0, len(todo), step))
                return
            step = max(1, min(BATCH, (8 << 20) // max(n, 64 * beam)))
            again = []
            for i in range(0, len(todo), step):
                rows = todo[i : i + step]
                ids, sims = self.search(queries[rows], beam)
                full = sims[:, -1] >= low
                again.append(rows[full])
                r, c = np.nonzero((sims >= low) & ~full[:, None] & (ids >= 0))
                yield rows[r], ids[r, c]
            todo, beam = np.concatenate(again), WIDEST  # blocked products of a shard cost no more than a wider search

    def within(self, queries: np.ndarray, threshold: float, beam: int):
        """(query, member) pairs of at least about the threshold."""
        out = []
        for q, m in self.matches(queries, threshold, beam):
            if m is None:
                r, m = np.nonzero(queries[q] @ self.vectors.T >= np.float32(threshold - 1e-5))
                q = q[r]
            out.append((q, m))
        return tuple(np.concatenate(x) for x in zip(*out)) if out else (np.zeros(0, np.int64), np.zeros(0, np.int64))


VECTORS = "vec_id long, d int, code long, code2 long, vec binary"
_VECTORS = pa.schema([("vec_id", pa.int64()), ("d", pa.int32()), ("code", pa.int64()), ("code2", pa.int64()), ("vec", pa.binary())])


def _clean(batches):
    """Vectors as doubles with a hash of their bits; unusable ones have no bytes."""
    for b in batches:
        vec = []
        for v in b.column(1).to_pylist() if b.column(1).null_count or b.column(1).values.null_count else [x.values.to_numpy(zero_copy_only=False) if x.is_valid else None for x in b.column(1)]:
            x = np.array([np.nan if y is None else y for y in v], np.float64) if v is not None else np.zeros(0)
            vec.append(x + 0.0 if len(x) and np.isfinite(x).all() and x.any() else None)
        h = []
        for salt in (3, 11):
            w = lambda n: mix64(np.arange(1, n + 1, dtype=U64) * U64(0x9E3779B97F4A7C15) + U64(salt))
            h.append([None if x is None else int(mix64(np.atleast_1d((mix64(x.view(U64) + U64(salt)) * w(len(x))).sum())).view(np.int64)[0]) for x in vec])
        yield pa.record_batch([b.column(0).cast(pa.int64()), pa.array([0 if x is None else len(x) for x in vec], pa.int32()), pa.array(h[0], pa.int64()), pa.array(h[1], pa.int64()), pa.array([None if x is None else x.tobytes() for x in vec], pa.binary())], schema=_VECTORS)


class Links:
    """Least labels of linked nodes: members first, then queries."""

    def __init__(self, n: int):
        self.root = np.arange(n)

    def join(self, a: np.ndarray, b: np.ndarray) -> None:
        while True:
            p, q = self.root[a], self.root[b]
            apart = p != q
            if not apart.any():
                return
            a, b, p, q = a[apart], b[apart], p[apart], q[apart]
            np.minimum.at(self.root, np.maximum(p, q), np.minimum(p, q))
            while not ((up := self.root[self.root]) == self.root).all():
                self.root = up


FOUND = "a long, b long, n long"
_FOUND = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("n", pa.int64())])
BUILT = "name string, d int, layers int, beam int, recall double"
_BUILT = pa.schema([("name", pa.string()), ("d", pa.int32()), ("layers", pa.int32()), ("beam", pa.int32()), ("recall", pa.float64())])


def _built(folder: str, threshold: float, wanted: float):
    """Rows come sorted by (shard, d, place): hierarchies of whole shards in the shared folder, and a row about each."""

    def written(place, own):
        raw = np.frombuffer(b"".join(v for _, _, v in own)).reshape(len(own), -1)
        norm = np.sqrt((raw * raw).sum(1))
        world = SmallWorld((raw / norm[:, None]).astype(np.float32))
        beam, recall = world.audited_beam(threshold, wanted)
        name = f"{place[0]}-{place[1]}"
        arrays = {"node": np.array([i for i, _, _ in own]), "count": np.array([c for _, c, _ in own], np.float64), "raw": raw, "norm": norm, "unit": world.vectors} | {f"near-{k}": x.near for k, x in enumerate(world.layers)}
        for kind, array in arrays.items():
            save(folder, f"{name}-{kind}", array)
        return pa.record_batch([pa.array([name]), pa.array([place[1]], pa.int32()), pa.array([len(world.layers)], pa.int32()), pa.array([beam], pa.int32()), pa.array([recall])], schema=_BUILT)

    def run(batches):
        place, own = None, []
        for b in batches:
            for shard, d, node, n, vec in zip(*(b.column(k).to_pylist() for k in range(5))):
                if (shard, d) != place and own:
                    yield written(place, own)
                    own = []
                place = shard, d
                own.append((node, n, vec))
        if own:
            yield written(place, own)

    return run


class Opened(SmallWorld):
    """A hierarchy of the shared folder, mapped."""

    def __init__(self, folder: str, name: str, layers: int, beam: int):
        of = lambda kind: np.load(f"{folder}/{name}-{kind}.npy", mmap_mode="r")
        self.node, self.count, self.raw, self.norm, self.vectors, self.beam, self.layers = of("node"), np.asarray(of("count")), of("raw"), np.asarray(of("norm")), of("unit"), beam, []
        for k in range(layers):
            layer = Layer(0, 0)
            layer.near = of(f"near-{k}")
            self.layers.append(layer)


def _asked(folder: str, shards: list, threshold: float):
    """A task's vectors ask every shard: (node, -1, linked vectors) and forests of links."""

    def linked(world: Opened, node, vec, norm, total):
        n = len(world.node)
        by_node = np.argsort(world.node)
        own = np.minimum(np.searchsorted(world.node, node, sorter=by_node), n - 1)
        own = np.where(world.node[by_node[own]] == node, by_node[own], -1)
        links = Links(n + len(node))
        has = np.flatnonzero(own >= 0)
        links.join(own[has], n + has)
        unit = (vec / norm[:, None]).astype(np.float32)
        for q, m in world.matches(unit, threshold, world.beam):
            if m is None:
                hit = (vec[q] @ world.raw.T) / (norm[q, None] * world.norm) >= threshold
                mine = own[q] >= 0
                hit[np.flatnonzero(mine), own[q][mine]] = False
                total[q] += hit @ world.count
                # the first one of each, then those that are not yet of one tree
                some = np.flatnonzero(hit.any(1))
                links.join(n + q[some], hit[some].argmax(1))
                r, m = np.nonzero(hit & (links.root[:n] != links.root[n + q, None]))
                links.join(n + q[r], m)
                continue
            dot = np.empty(len(q))
            for i in range(0, len(q), 1 << 15):
                x, y = q[i : i + (1 << 15)], m[i : i + (1 << 15)]
                dot[i : i + (1 << 15)] = (vec[x] * world.raw[y]).sum(1) / (norm[x] * world.norm[y])
            ok = (dot >= threshold) & (own[q] != m)
            q, m = q[ok], m[ok]
            total += np.bincount(q, world.count[m], len(total))
            links.join(n + q, m)
        names = np.concatenate([world.node, node])
        far = names[links.root]
        some = np.flatnonzero(far != names)
        return names[some], far[some]

    def run(batches):
        held: dict[int, list] = {}
        for b in batches:
            for d, node, vec in zip(*(b.column(k).to_pylist() for k in range(3))):
                held.setdefault(d, []).append((node, vec))
        for d, rows in held.items():
            node = np.array([i for i, _ in rows])
            vec = np.frombuffer(b"".join(v for _, v in rows)).reshape(len(rows), -1)
            norm, total = np.sqrt((vec * vec).sum(1)), np.zeros(len(rows))
            for name, of, layers, beam in shards:
                if of == d:
                    x, y = linked(Opened(folder, name, layers, beam), node, vec, norm, total)
                    for i in range(0, len(x), 100_000):
                        k = len(x[i : i + 100_000])
                        yield pa.record_batch([pa.array(x[i : i + k]), pa.array(y[i : i + k]), pa.array([None] * k, pa.int64())], schema=_FOUND)
            yield pa.record_batch([pa.array(node), pa.array([None] * len(node), pa.int64()), pa.array(total.astype(np.int64))], schema=_FOUND)

    return run


def embedding_duplicates(vectors: DataFrame, threshold: float = 0.9, wanted_recall: float = 0.98, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """Per vector: vec_id, n_links, component_id (least vec_id reachable over links), kept."""
    spark = vectors.sparkSession
    folder = f"{local_path(shared_folder(spark))}/graphs-{uuid.uuid4().hex}"
    clean = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding")).mapInArrow(_clean, VECTORS).checkpoint()
    usable = clean.where("vec is not null and vec_id is not null")
    classes = usable.groupBy("d", "code", "code2").agg(F.min("vec_id").alias("rep"), F.countDistinct("vec_id").alias("n"), F.min("vec").alias("vec"))
    classes = classes.withColumn("node", F.xxhash64("code", "code2", "d")).checkpoint()
    rows = classes.count()
    shards = max(LEAST_SHARDS, -(-rows // shard_rows))
    own = classes.select(F.pmod("node", F.lit(shards)).cast("int").alias("shard"), "d", "node", "n", "vec")
    built = own.repartitionByRange(min(shards, 4096), "shard", "d").sortWithinPartitions("shard", "d", "node").mapInArrow(_built(folder, threshold, wanted_recall), BUILT)
    # one row a shard
    built = [(r.name, r.d, r.layers, r.beam) for r in built.checkpoint().collect()]
    tasks = max(shuffle_width(spark), -(-rows // QUERIES))
    found = classes.select("d", "node", "vec").repartition(tasks, "node").mapInArrow(_asked(folder, built, threshold), FOUND).checkpoint()
    links = found.where("b is null").select(F.col("a").alias("asked"), F.col("n").alias("links"))
    member = components(found.where("b is not null").select("a", "b"))
    named = classes.select("d", "code", "code2", "rep", "node", F.col("n").alias("copies")).join(member, F.col("node") == F.col("id"), "left").withColumn("component", F.coalesce("component", "node"))
    least = named.groupBy(F.col("component").alias("of")).agg(F.min("rep").alias("least"))
    per_class = named.join(least, F.col("component") == F.col("of")).join(links, F.col("node") == F.col("asked"), "left").select("d", "code", "code2", (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).cast("long").alias("n_links"), "least")
    out = clean.select("vec_id", "d", F.when(F.col("vec_id").isNotNull(), F.col("code")).alias("code"), "code2").join(per_class, ["d", "code", "code2"], "left")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"), F.coalesce("least", "vec_id").alias("component_id")).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))
