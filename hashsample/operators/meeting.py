"""Queries meet the whole index inside their own task, so that candidates are never exchanged.

The index goes to the workers once: ids in order, buckets as places among them,
and vectors where candidates are scored. All pairs of a query come up in one
place, so counts, ranks and samples of a query need no exchange. What is sent is
bounded by ``MEETING_BYTES``; ``meet`` gives None beyond it, and where ids
repeat, and callers then use the plans in ``sampling``, which exchange pairs.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..families.base import rows_of
from ..families.srp import SRP
from ..streaming.buckets import draw60
from .sampling import running_totals

MEETING_BYTES = 256 << 20
ROWS = 1 << 17  # of a record batch
SCORES = 1 << 21  # of one matrix product
CELLS = 1 << 26  # of queries by items that are held at once
NONE = np.zeros(0, np.int32)


class Buckets:
    """ids in order; for each table its codes in order, and where their buckets start among ``members``, the places of items."""

    def __init__(self, ids: np.ndarray, codes: np.ndarray, live: np.ndarray, vectors: np.ndarray | None):
        self.ids, self.vectors = ids, vectors
        self.codes, self.starts, members, n = [], [], [], 0
        for column in codes.T:
            order = np.flatnonzero(live)[np.argsort(column[live], kind="stable")]
            k, at = np.unique(column[order], return_index=True)
            self.codes.append(k)
            self.starts.append(np.append(at, len(order)) + n)
            members.append(order.astype(np.int32))
            n += len(order)
        self.members = np.concatenate(members)
        self.norms = None if vectors is None else np.linalg.norm(vectors, axis=1)

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "scratch"}

    @property
    def marks(self) -> tuple[np.ndarray, np.ndarray]:
        if "scratch" not in self.__dict__:
            self.scratch = np.zeros(len(self.ids), np.int32), np.zeros(len(self.ids), np.int64)
        return self.scratch

    def spans(self, codes: np.ndarray, live: np.ndarray) -> tuple[list, list]:
        """Where the bucket of every (query, table) starts and ends among ``members``."""
        lo, hi = np.zeros(codes.shape, np.int64), np.zeros(codes.shape, np.int64)
        for t, (k, s) in enumerate(zip(self.codes, self.starts)):
            if len(k):
                at = np.minimum(np.searchsorted(k, codes[:, t]), len(k) - 1)
                hit = (k[at] == codes[:, t]) & live
                lo[:, t], hi[:, t] = np.where(hit, s[at], 0), np.where(hit, s[at + 1], 0)
        return lo.tolist(), hi.tolist()

    def freqs(self, lo: list, hi: list) -> tuple[np.ndarray, np.ndarray]:
        """(places, tables that hold them) of one query, in no order."""
        parts = [self.members[a:b] for a, b in zip(lo, hi) if b > a]
        if not parts:
            return NONE, NONE
        count, last = self.marks
        for p in parts:
            count[p] += 1
        every = np.concatenate(parts)
        n = np.arange(len(every))
        last[every] = n
        found = every[last[every] == n]
        freq = count[found]
        count[found] = 0
        return found, freq

    def new_places(self, lo: list, hi: list, at: int | None) -> tuple[np.ndarray, int]:
        """How many places each table adds to those before it, and the first table that holds place ``at``, or -1."""
        first = self.marks[1].view(np.int16)
        if at is not None:
            first[at] = -1
        # later writes stay, so tables come in from the last to the first
        size = np.subtract(hi, lo)[::-1]
        every = np.concatenate([self.members[a:b] for a, b in zip(lo[::-1], hi[::-1])]).astype(np.intp)
        table = np.repeat(np.arange(len(lo), dtype=np.int16)[::-1], size)
        first[every] = table
        upto = np.append(0, np.cumsum(first.take(every) == table))
        end = np.cumsum(size)
        return (upto[end] - upto[end - size])[::-1], -1 if at is None else int(first[at])

    def visits(self, lo: list, hi: list, order, beta: int | None = None) -> list[np.ndarray]:
        """New places of each table in turn, until beta are found; later tables are left out."""
        count, _ = self.marks
        out, total = [], 0
        for t in order:
            p = self.members[lo[t] : hi[t]]
            p = p[count[p] == 0]
            count[p] = 1
            out.append(p)
            total += len(p)
            if beta is not None and total >= beta:
                break
        for p in out:
            count[p] = 0
        return out


def top(found: np.ndarray, freq: np.ndarray, beta: int, places: int) -> np.ndarray:
    """Indices of the beta most frequent, smaller places first among equals."""
    key = -freq.astype(np.int64) * places + found
    some = np.argpartition(key, beta - 1)[:beta] if beta < len(key) else np.arange(len(key))
    return some[np.argsort(key[some])]


def best(places: np.ndarray, score: np.ndarray, k: int) -> np.ndarray:
    """Indices of the k largest scores, smaller places first among equals."""
    if len(score) > k:
        some = np.flatnonzero(score >= np.partition(score, len(score) - k)[len(score) - k])
    else:
        some = np.arange(len(score))
    return some[np.lexsort((places[some], -score[some]))[:k]]


def table_turns(query: int, tables: int, seed: int) -> list[int]:
    """The tables in a query's own random order, as ``sampling.table_order``."""
    return sorted(range(tables), key=lambda t: (draw60(seed, query, t), t))


class Meeting:
    def __init__(self, queries: DataFrame, family: SRP, matrix, shared):
        self.queries, self.family, self.matrix, self.shared = queries, family, matrix, shared

    def run(self, each: Callable[[Buckets, int, list, list, np.ndarray], tuple], schema: str, names: list[str]) -> DataFrame:
        """each(buckets, query id, starts, ends, scoring vector) gives columns as arrays; they leave in batches."""
        matrix, shared, K, L, d = self.matrix, self.shared, self.family.K, self.family.L, self.family.d

        def work(batches) -> Iterator[pa.RecordBatch]:
            powers = 1 << np.arange(K, dtype=np.int64)
            for b in batches:
                if not b.num_rows:
                    continue
                v = rows_of(b.column(1), d)
                raw = rows_of(b.column(2), shared.value.vectors.shape[1]) if shared.value.vectors is not None else v
                q = np.floor(v * (1 << 20))
                codes = ((q @ matrix.value >= 0).reshape(-1, L, K) * powers).sum(2)
                lo, hi = shared.value.spans(codes, q.any(1))
                held, n = [], 0
                for i, row in enumerate(b.column(0).to_pylist()):
                    out = each(shared.value, row, lo[i], hi[i], raw[i])
                    if len(out[0]):
                        held.append(out)
                        n += len(out[0])
                    if n >= ROWS:
                        yield pa.record_batch([pa.array(np.concatenate(c)) for c in zip(*held)], names=names)
                        held, n = [], 0
                if n:
                    yield pa.record_batch([pa.array(np.concatenate(c)) for c in zip(*held)], names=names)

        return self.queries.mapInArrow(work, schema)

    def pairs(self, pick: Callable, extra: str = "") -> DataFrame:
        """(query_id, item_id, ...): pick gives places and further columns."""

        def each(b, row, lo, hi, v):
            places, *more = pick(b, row, lo, hi, v)
            return np.full(len(places), row, np.int64), b.ids[places], *more

        return self.run(each, "query_id long, item_id long" + (f", {extra}" if extra else ""), ["query_id", "item_id"] + [x.split()[0] for x in extra.split(",") if x])

    def union(self) -> DataFrame:
        """Items found in any table. Pairs of a block of queries leave item by item, so that files hold runs of items and numbers of few queries."""
        shared, spans = self.shared, self._spans

        def work(batches):
            for b in batches:
                if not b.num_rows:
                    continue
                items, rows = shared.value, list(spans(b))
                step = max(1, CELLS // len(items.ids))
                for i in range(0, len(rows), step):
                    some = rows[i : i + step]
                    ids = np.array([row for row, _, _ in some], np.int64)
                    hit = np.zeros((len(items.ids), len(some)), bool)
                    for k, (_, lo, hi) in enumerate(some):
                        for x, y in zip(lo, hi):
                            hit[items.members[x:y], k] = True
                    piece = max(1, ROWS // len(some))
                    for j in range(0, len(hit), piece):
                        place, k = np.divmod(np.flatnonzero(hit[j : j + piece]), len(some))
                        if len(k):
                            yield pa.record_batch([pa.array(ids[k]), pa.array(items.ids[j + place])], names=["query_id", "item_id"])

        return self.queries.mapInArrow(work, "query_id long, item_id long")

    def candidates(self, least: int) -> DataFrame:
        """Items found in ``least`` tables or more."""

        def pick(b, row, lo, hi, v):
            found, freq = b.freqs(lo, hi)
            return (found[freq >= least],)

        return self.pairs(pick)

    def hard_threshold(self, least: int) -> DataFrame:
        """(query_id, item_id, freq)."""

        def pick(b, row, lo, hi, v):
            found, freq = b.freqs(lo, hi)
            return found[freq >= least], freq[freq >= least].astype(np.int64)

        return self.pairs(pick, "freq long")

    def top_frequency(self, beta: int) -> DataFrame:
        """(query_id, item_id, freq)."""

        def pick(b, row, lo, hi, v):
            found, freq = b.freqs(lo, hi)
            o = top(found, freq, beta, len(b.ids))
            return found[o], freq[o].astype(np.int64)

        return self.pairs(pick, "freq long")

    def frequency_profile(self) -> DataFrame:
        """(freq, pairs)."""
        L = self.family.L

        def each(b, row, lo, hi, v):
            n = np.bincount(b.freqs(lo, hi)[1], minlength=L + 1)
            return np.flatnonzero(n).astype(np.int64), n[n > 0].astype(np.int64)

        return self.run(each, "freq long, pairs long", ["freq", "pairs"]).groupBy("freq").agg(F.sum("pairs").alias("pairs"))

    def vanilla(self, beta: int, seed: int = 3, overflow: str = "keep") -> DataFrame:
        """(query_id, item_id, first_rank), as ``sampling.sample_vanilla`` for beta > 0."""
        L = self.family.L

        def pick(b, row, lo, hi, v):
            parts = b.visits(lo, hi, table_turns(row, L, seed), beta)
            over = sum(map(len, parts)) - beta
            if overflow == "trim" and over > 0:
                # only the last bucket has too many
                last = parts[-1]
                drawn = np.array([draw60(seed, row, i) for i in b.ids[last].tolist()], np.int64)
                parts[-1] = last[np.lexsort((last, drawn))[: len(last) - over]]
            return np.concatenate(parts), np.repeat(np.arange(1, len(parts) + 1), [len(p) for p in parts])

        return self.pairs(pick, "first_rank long")

    def vanilla_sizes(self, beta: int, seed: int = 3) -> DataFrame:
        """(query_id, n) of queries that ``vanilla`` selects some for."""
        L = self.family.L

        def each(b, row, lo, hi, v):
            n = sum(map(len, b.visits(lo, hi, table_turns(row, L, seed), beta)))
            return np.full(int(n > 0), row, np.int64), np.full(int(n > 0), n, np.int64)

        return self.run(each, "query_id long, n long", ["query_id", "n"])

    def first_bucket(self, seed: int = 3) -> DataFrame:
        """Items of each query's first table."""
        L = self.family.L
        return self.pairs(lambda b, row, lo, hi, v: (b.visits(lo, hi, table_turns(row, L, seed)[:1])[0],))

    def cost(self, beta: int, seed: int) -> DataFrame:
        """As ``sampling.probe_cost``: of queries with codes."""
        L = self.family.L

        def each(b, row, lo, hi, v):
            if not np.floor(v * (1 << 20)).any():
                return (np.zeros(0, np.int64),) * 5
            parts = [len(p) for p in b.visits(lo, hi, table_turns(row, L, seed))]
            upto = np.cumsum(parts)
            tau = int(np.argmax(upto >= beta)) + 1 if upto[-1] >= beta else L
            return tuple(np.array([x], np.int64) for x in (row, sum(hi) - sum(lo), upto[-1], tau, upto[tau - 1]))

        names = ["query_id", "rows", "distinct_items", "tau", "selected"]
        return self.run(each, ", ".join(f"{n} long" for n in names), names)

    def by_tables(self, target: Callable[[int], int]) -> DataFrame:
        """(tables, candidates, found): distinct items in the first 1, 2, ... tables, and whether the target is one of them."""
        L = self.family.L

        def each(b, row, lo, hi, v):
            at = np.searchsorted(b.ids, target(row))
            new, first = b.new_places(lo, hi, at if at < len(b.ids) and b.ids[at] == target(row) else None)
            t = np.flatnonzero(new)
            return t, new[t], (t == first).astype(np.int64)

        new = self.run(each, "t long, candidates long, found long", ["t", "candidates", "found"])
        return running_totals(new.groupBy("t").agg(F.sum("candidates").alias("candidates"), F.sum("found").alias("found")), L)

    def two_samples(self, beta: int, least: int) -> DataFrame:
        """(query_id, often, enough): items of the most frequent and of the hard-threshold sample, a list of each."""
        shared, each = self.shared, self._spans

        def work(batches):
            for b in batches:
                if not b.num_rows:
                    continue
                rows = []
                for row, lo, hi in each(b):
                    found, freq = shared.value.freqs(lo, hi)
                    ids = shared.value.ids
                    rows.append((row, ids[found[top(found, freq, beta, len(ids))]], ids[found[freq >= least]]))
                    if sum(len(r[2]) for r in rows) >= ROWS:
                        yield lists(rows)
                        rows = []
                if rows:
                    yield lists(rows)

        def lists(rows):
            cut = lambda c: pa.ListArray.from_arrays(pa.array(np.cumsum([0] + [len(x) for x in c]).astype(np.int32)), pa.array(np.concatenate(c)))
            return pa.record_batch([pa.array([r[0] for r in rows], pa.int64()), cut([r[1] for r in rows]), cut([r[2] for r in rows])], names=["query_id", "often", "enough"])

        return self.queries.mapInArrow(work, "query_id long, often array<long>, enough array<long>")

    @property
    def _spans(self):
        matrix, shared, K, L, d = self.matrix, self.shared, self.family.K, self.family.L, self.family.d

        def each(b):
            q = np.floor(rows_of(b.column(1), d) * (1 << 20))
            codes = ((q @ matrix.value >= 0).reshape(-1, L, K) * (1 << np.arange(K, dtype=np.int64))).sum(2)
            lo, hi = shared.value.spans(codes, q.any(1))
            return zip(b.column(0).to_pylist(), lo, hi)

        return each

    def scored_rows(self, use: Callable, schema: str, names: list[str]) -> DataFrame:
        """use(buckets, query id, starts, ends, scores of all items by one matrix product, norm of the query): columns as arrays."""
        shared, spans = self.shared, self._spans

        def work(batches):
            for b in batches:
                if not b.num_rows:
                    continue
                items = shared.value
                raw = rows_of(b.column(2), items.vectors.shape[1])
                rows, step = list(spans(b)), max(1, SCORES // max(1, len(items.ids)))
                held, n = [], 0
                for i in range(0, len(rows), step):
                    dots = raw[i : i + step] @ items.vectors.T
                    for (row, lo, hi), s, v in zip(rows[i : i + step], dots, raw[i : i + step]):
                        out = use(items, row, lo, hi, s, np.linalg.norm(v))
                        if len(out[0]):
                            held.append(out)
                            n += len(out[0])
                    if n >= ROWS:
                        yield pa.record_batch([pa.array(np.concatenate(c)) for c in zip(*held)], names=names)
                        held, n = [], 0
                if n:
                    yield pa.record_batch([pa.array(np.concatenate(c)) for c in zip(*held)], names=names)

        return self.queries.mapInArrow(work, schema)

    def rerank_cosine(self, k: int) -> DataFrame:
        """(query_id, item_id, score, rank): the k best of all candidates by cosine to four decimals."""

        def use(b, row, lo, hi, s, norm):
            found, _ = b.freqs(lo, hi)
            score = np.round(s[found] / (norm * b.norms[found]), 4) + 0.0
            o = best(found, score, k)
            return np.full(len(o), row, np.int64), b.ids[found[o]], score[o], np.arange(1, len(o) + 1)

        return self.scored_rows(use, "query_id long, item_id long, score double, rank long", ["query_id", "item_id", "score", "rank"])

    def rerank_l2(self, k: int, least: int) -> DataFrame:
        """(query_id, item_id, score, rank): the k nearest of those found in ``least`` tables or more, by distance to four decimals."""

        def pick(b, row, lo, hi, v):
            found, freq = b.freqs(lo, hi)
            found = found[freq >= least]
            score = np.round(np.sqrt(((b.vectors[found] - v) ** 2).sum(1)), 4) + 0.0
            o = best(found, -score, k)
            return found[o], score[o], np.arange(1, len(o) + 1)

        return self.pairs(pick, "score double, rank long")

    def recall(self, k: int) -> DataFrame:
        """(query_id, relevant, found): of the k best of all items by cosine to four decimals, how many are candidates."""

        def use(b, row, lo, hi, s, norm):
            with np.errstate(invalid="ignore", divide="ignore"):
                s = s / (norm * b.norms)
            s = np.where(np.isnan(s), -np.inf, s)
            # k blocks' maxima bound the k-th best from below
            width = max(1, len(s) // (8 * k))
            tops = s[: len(s) // width * width].reshape(-1, width).max(1)
            floor = np.partition(tops, len(tops) - k)[len(tops) - k] if len(tops) >= k else -np.inf
            near = np.flatnonzero((s >= floor - 1e-4) & (s > -np.inf))
            near = near[best(near, np.round(s[near], 4) + 0.0, k)]
            hit = np.isin(near, b.freqs(lo, hi)[0])
            return tuple(np.array([x], np.int64) for x in (row, len(near), hit.sum()))

        return self.scored_rows(use, "query_id long, relevant long, found long", ["query_id", "relevant", "found"])

    def finds(self, targets: Callable[[int], int]) -> DataFrame:
        """(query_id, found): whether a query's target is one of its candidates."""

        def each(b, row, lo, hi, v):
            at = np.searchsorted(b.ids, targets(row))
            hit = at < len(b.ids) and b.ids[at] == targets(row) and any((b.members[x:y] == at).any() for x, y in zip(lo, hi))
            return np.array([row], np.int64), np.array([hit], np.int64)

        return self.run(each, "query_id long, found long", ["query_id", "found"])

    def deciles(self) -> DataFrame:
        """(tenth, pairs, selected) of all pairs, by cosine to four decimals."""

        def use(b, row, lo, hi, s, norm):
            with np.errstate(invalid="ignore", divide="ignore"):
                s = np.round(s / (norm * b.norms), 4) + 0.0
            known = ~np.isnan(s)
            tenth = np.minimum(9, np.floor((np.where(known, s, 0) + 1) * 5)).astype(np.int64)
            found, _ = b.freqs(lo, hi)
            pairs, selected = np.bincount(tenth[known], minlength=10), np.bincount(tenth[found[known[found]]], minlength=10)
            some = np.flatnonzero(pairs)
            return some.astype(np.int64), pairs[some].astype(np.int64), selected[some].astype(np.int64)

        r = self.scored_rows(use, "tenth long, pairs long, selected long", ["tenth", "pairs", "selected"])
        return r.groupBy("tenth").agg(F.sum("pairs").alias("pairs"), F.sum("selected").alias("selected"))

    def mean_products(self, beta: int, least: int, seed: int = 3) -> DataFrame:
        """(strategy, pairs, total): selected pairs and the sum of their inner products to four decimals."""
        L = self.family.L
        strategies = np.array(["vanilla", "top_frequency", "hard_threshold"])

        def use(b, row, lo, hi, s, norm):
            found, freq = b.freqs(lo, hi)
            kept = np.concatenate(b.visits(lo, hi, table_turns(row, L, seed), beta)), found[top(found, freq, beta, len(b.ids))], found[freq >= least]
            return strategies, np.array([len(p) for p in kept], np.int64), np.array([(np.round(s[p], 4) + 0.0).sum() for p in kept])

        r = self.scored_rows(use, "strategy string, pairs long, total double", ["strategy", "pairs", "total"])
        return r.groupBy("strategy").agg(F.sum("pairs").alias("pairs"), F.sum("total").alias("total"))


def meet(family: SRP, queries: DataFrame, items: DataFrame, vectors: str | None = None) -> Meeting | None:
    """queries, items: (id, vec), of distinct ids; ``vectors`` names the column that candidates are scored by. None where the index is too large to send or ids repeat."""
    spark = items.sparkSession
    size = items.count()
    if not size or size * (8 + 4 * family.L + 12 + 8 * family.d * (1 if vectors is None else 2)) > MEETING_BYTES:
        return None
    got = items.select("id", "vec", *([F.col(vectors).alias("raw")] if vectors else [])).toArrow()
    ids = got.column("id").to_numpy()
    order = np.argsort(ids, kind="stable")
    ids = ids[order]
    if got.column("id").null_count or (ids[1:] == ids[:-1]).any():
        return None
    dense = lambda c, d: rows_of(got.column(c).combine_chunks(), d)[order]
    m = family.matrix(spark)
    q = np.floor(dense("vec", family.d) * (1 << 20))
    codes = ((q @ m >= 0).reshape(-1, family.L, family.K) * (1 << np.arange(family.K, dtype=np.int64))).sum(2)
    raw = None
    if vectors:
        first = got.column("raw")[0].as_py()
        raw = dense("raw", len(first or ()))
    buckets, sc = Buckets(ids, codes, q.any(1), raw), spark.sparkContext
    return Meeting(queries.select("id", "vec", *([F.col(vectors).alias("raw")] if vectors else [])), family, sc.broadcast(m), sc.broadcast(buckets))
