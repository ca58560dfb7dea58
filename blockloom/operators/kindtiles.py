"""The graph of kinds as arrays that every task gets: edges are made, weighed and counted by ranges of kinds, and none is written or shuffled."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockloom.scratch import stage

#: Members of kinds that are sent to every task; members met at once; members met by one task.
SENT_MEMBERS, SLOTS, TILE_SLOTS = 8_000_000, 1_000_000, 4_000_000


def _rounded(x: np.ndarray) -> np.ndarray:
    """Half up at 9 places, as Spark rounds."""
    return np.floor(x * 1e9 + 0.5) / 1e9


@dataclass
class Sent:
    """Kinds by code: side, n, b, least id, blocks at starts; members of block and side at firsts. Then what passes found: d, means, whole."""

    two: bool
    code: np.ndarray
    side: np.ndarray
    n: np.ndarray
    least: np.ndarray
    starts: np.ndarray
    blocks: np.ndarray
    firsts: np.ndarray
    inside: np.ndarray
    cost: np.ndarray
    log_b: np.ndarray
    log_d: np.ndarray | None = None
    means: np.ndarray | None = None
    whole: np.ndarray | None = None

    def met(self, lo: int, hi: int) -> np.ndarray:
        """The places of the blocks of kinds lo to hi among the members that they meet."""
        blocks, side = self.blocks[self.starts[lo] : self.starts[hi]], np.repeat(self.side[lo:hi], np.diff(self.starts[lo : hi + 1]))
        return blocks * 2 + (1 - side if self.two else 0)

    def edges(self, lo: int, hi: int) -> Iterator[tuple[np.ndarray, ...]]:
        """(e, o, m, shared, arcs) of all edges of kinds lo to hi, whole kinds at a time: m neighbours of an entity of e are of o."""
        place = self.met(lo, hi)
        width = np.diff(self.firsts)[place]
        upto = np.append(0, np.cumsum(width))[self.starts[lo : hi + 1] - self.starts[lo]]
        i = 0
        while i < hi - lo:
            j = max(i + 1, int(np.searchsorted(upto, upto[i] + SLOTS, "right")) - 1)
            part = slice(self.starts[lo + i] - self.starts[lo], self.starts[lo + j] - self.starts[lo])
            size, at = width[part], place[part]
            kind = np.repeat(np.arange(lo + i, lo + j), np.diff(self.starts[lo + i : lo + j + 1]))
            e = np.repeat(kind, size)
            o = self.inside[np.repeat(self.firsts[at] - (np.cumsum(size) - size), size) + np.arange(len(e))]
            arcs = np.repeat(self.cost[at // 2], size)
            shared = np.ones(len(e), np.int64)
            if not self.two:
                real = (e != o) | (self.n[e] > 1)
                e, o, arcs, shared = e[real], o[real], arcs[real], shared[real]
            if len(kind) > j - i and len(e):
                both = e * len(self.n) + o
                order = np.argsort(both, kind="stable")
                first = np.flatnonzero(np.diff(both[order], prepend=-1))
                arcs, shared = np.add.reduceat(arcs[order], first), np.diff(np.append(first, len(e)))
                e, o = e[order[first]], o[order[first]]
            if len(e):
                yield e, o, self.n[o] - (e == o), shared, _rounded(arcs)
            i = j

    def weights(self, e, o, shared, arcs) -> list[np.ndarray]:
        """In the order of SCHEMES; the same from both ends."""
        b = np.diff(self.starts)
        js = shared / (b[e] + b[o] - shared)
        return [arcs, shared.astype(float), _rounded(shared * (self.log_b[e] * self.log_b[o])), _rounded(js), _rounded(js * (self.log_d[e] * self.log_d[o]))]

    def left(self, e, o) -> np.ndarray:
        return self.side[e] == 0 if self.two else e <= o

    def pairs(self, e, o) -> np.ndarray:
        return np.where(e == o, self.n[e] * (self.n[e] - 1) // 2, self.n[e] * self.n[o])


def _nearest(w: np.ndarray, least: np.ndarray, k: int) -> np.ndarray:
    """The places of the k first by weight, then least id."""
    if len(w) <= k:
        return np.arange(len(w))
    last = np.partition(w, len(w) - k)[len(w) - k]
    heavier, tied = np.flatnonzero(w > last), np.flatnonzero(w == last)
    rest = k - len(heavier)
    return np.append(heavier, tied if len(tied) <= rest else tied[np.argpartition(least[tied], rest - 1)[:rest]])


def _rows(**columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({k: pa.array(v) for k, v in columns.items()})


def _degrees(g: Sent, lo: int, hi: int):
    d = np.zeros(hi - lo, np.int64)
    for e, _, m, _, _ in g.edges(lo, hi):
        d += np.bincount(e - lo, m, hi - lo).astype(np.int64)
    yield _rows(at=np.arange(lo, hi), d=d)


def _summed(k: int):
    """Rows (what, scheme, kind, other, w, n): 0 means, 1 the nearest kinds, 2 pairs of each weight, 3 sums of all weights."""

    def run(g: Sent, lo: int, hi: int):
        for e, o, m, shared, arcs in g.edges(lo, hi):
            heads = np.flatnonzero(np.diff(e, prepend=-1))
            ends, kinds = np.append(heads[1:], len(e)), e[heads]
            left, pairs, least = g.left(e, o), g.pairs(e, o), g.least[o]
            per = np.add.reduceat(m, heads)
            for i, w in enumerate(g.weights(e, o, shared, arcs)):
                out = lambda what, kind, other, w, n, i=i: _rows(what=np.full(len(w), what, np.int32), scheme=np.full(len(w), i, np.int32), kind=kind, other=other, w=w, n=n)
                none = lambda x: np.zeros(len(x), np.int64)
                yield out(0, kinds, none(kinds), _rounded(np.add.reduceat(w * m, heads) / per), per)
                near = np.concatenate([a + _nearest(w[a:b], least[a:b], k) for a, b in zip(heads.tolist(), ends.tolist(), strict=True)])
                yield out(1, g.code[e[near]], g.code[o[near]], w[near], none(near))
                if left.any():
                    values, at = np.unique(w[left], return_inverse=True)
                    n = np.bincount(at, pairs[left]).astype(np.int64)
                    yield out(2, none(values), none(values), values, n)
                    yield out(3, none(n[:1]), none(n[:1]), np.array([(w[left] * pairs[left]).sum()]), np.array([n.sum()]))

    return run


def _above(g: Sent, lo: int, hi: int):
    """Pairs that WEP, WNP and ReWNP keep, by scheme."""
    kept = np.zeros((len(g.whole), 3), np.int64)
    hi = min(hi, int((g.side == 0).sum()))  # kinds are in order of sides
    for e, o, _, shared, arcs in g.edges(lo, hi) if lo < hi else ():
        mine = g.left(e, o)
        pairs = g.pairs(e, o) * mine
        for i, w in enumerate(g.weights(e, o, shared, arcs)):
            a, b = w >= g.means[i][e], w >= g.means[i][o]
            kept[i] += [pairs[w >= g.whole[i]].sum(), pairs[a | b].sum(), pairs[a & b].sum()]
    yield _rows(scheme=np.arange(len(kept), dtype=np.int32), wep=kept[:, 0], wnp=kept[:, 1], rewnp=kept[:, 2])


def _of_weight(scheme: int, weight: float, only: int | None):
    """The edges of a weight, of all left kinds or of one; two-sided without `only`: as (kind, its pairs an entity)."""

    def run(g: Sent, lo: int, hi: int):
        if only is not None:
            at = int(np.searchsorted(g.code, only))
            lo, hi = max(lo, at), min(hi, at + 1)
        for e, o, m, shared, arcs in g.edges(lo, hi) if lo < hi else ():
            tied = (g.weights(e, o, shared, arcs)[scheme] == weight) & g.left(e, o)
            if g.two and only is None:
                n = np.bincount(e[tied] - lo, m[tied]).astype(np.int64)
                yield _rows(l=g.code[lo + np.flatnonzero(n)], r=n[n > 0])
            else:
                yield _rows(l=g.code[e[tied]], r=g.code[o[tied]])

    return run


def _gold(g: Sent, batch: pa.RecordBatch) -> pa.RecordBatch:
    """Weights of pairs of kinds l and r, which may share no block."""
    l, r = (np.searchsorted(g.code, batch.column(c).to_numpy()) for c in ("l", "r"))
    kind = np.repeat(np.arange(len(g.n)), np.diff(g.starts))
    blocks = int(g.blocks.max(initial=0)) + 1
    has = kind * blocks + g.blocks  # rises: blocks of a kind do
    size = np.diff(g.starts)[l]
    pair = np.repeat(np.arange(len(l)), size)
    mine = g.blocks[np.repeat(g.starts[l] - (np.cumsum(size) - size), size) + np.arange(len(pair))]
    want = r[pair] * blocks + mine
    there = has[np.minimum(np.searchsorted(has, want), len(has) - 1)] == want if len(has) else np.zeros(0, bool)
    shared = np.bincount(pair[there], minlength=len(l))
    arcs = _rounded(np.bincount(pair[there], g.cost[mine[there]], len(l)))
    some = np.flatnonzero(shared)
    w = np.column_stack(g.weights(l[some], r[some], shared[some], arcs[some]))
    lists = pa.ListArray.from_arrays(pa.array(np.arange(0, w.size + 1, w.shape[1], dtype=np.int32)), pa.array(w.ravel()))
    kept = batch.take(pa.array(some))
    return pa.RecordBatch.from_arrays([*(kept.column(c) for c in ("left_id", "right_id", "l", "r")), lists], names=["left_id", "right_id", "l", "r", "w"])


class Tiles:
    """Passes over the edges of kinds made (side, codes, ids, code) with blocks' cost (block_id, arcs)."""

    def __init__(self, made: DataFrame, cost: DataFrame, two_sided: bool, k: int):
        self.spark = made.sparkSession
        t = made.select("side", "codes", "code", F.size("ids").cast("long").alias("n"), F.col("ids")[0].alias("least")).orderBy("code").toArrow()
        c = cost.orderBy("block_id").toArrow()
        column = lambda of, name: of.column(name).to_numpy().astype(np.int64)
        lists = t.column("codes").combine_chunks()
        blocks = np.searchsorted(column(c, "block_id"), lists.flatten().to_numpy())
        side, starts = column(t, "side"), np.append(0, np.cumsum(lists.value_lengths().to_numpy(zero_copy_only=False))).astype(np.int64)
        kind = np.repeat(np.arange(len(side)), np.diff(starts))
        place = blocks * 2 + side[kind]
        log_b = np.log(len(c) / np.diff(starts)) if len(side) else np.zeros(0)
        g = Sent(two_sided, column(t, "code"), side, column(t, "n"), column(t, "least"), starts, blocks, np.append(0, np.cumsum(np.bincount(place, minlength=2 * len(c)))), kind[np.argsort(place, kind="stable")], c.column("arcs").to_numpy(), log_b)
        slots = np.append(0, np.cumsum(np.diff(g.firsts)[g.met(0, len(side))]))[starts]
        tiles = max(3 * self.spark.sparkContext.defaultParallelism, int(slots[-1]) // TILE_SLOTS)
        self.bounds = np.maximum.accumulate(np.append(np.searchsorted(slots, np.linspace(0, slots[-1], tiles, endpoint=False)), len(side)))
        self.bounds[0] = 0
        self._send(g)
        found = self._pass(_degrees, "at long, d long").toArrow()
        d = np.zeros(len(side), np.int64)
        d[column(found, "at")] = column(found, "d")
        self._send(replace(g, log_d=np.log(int(g.n[d > 0].sum()) / np.maximum(d, 1)) if d.any() else np.zeros(len(d))))
        self.sums = stage(self._pass(_summed(k + 1), "what int, scheme int, kind long, other long, w double, n long"), "kind_sums")
        found = self.sums.where("what = 0").select("scheme", "kind", "w").toArrow()
        means, whole = np.zeros((5, len(side))), np.full(5, np.inf)
        means[column(found, "scheme"), column(found, "kind")] = found.column("w").to_numpy()
        for r in self.sums.where("what = 3").groupBy("scheme").agg((F.sum("w") / F.sum("n")).alias("mean")).collect():
            whole[r["scheme"]] = _rounded(np.array([r["mean"]]))[0]
        self._send(replace(self.graph, means=means, whole=whole))

    def _send(self, g: Sent) -> None:
        self.graph, self.sent = g, self.spark.sparkContext.broadcast(dict(vars(g)))  # arrays only: workers need not have this module

    def _pass(self, work: Callable, schema: str) -> DataFrame:
        sent, bounds = self.sent, self.bounds.tolist()

        def run(batches):
            g = Sent(**sent.value)
            for batch in batches:
                for t in batch.column(0).to_pylist():
                    if bounds[t] < bounds[t + 1]:
                        yield from work(g, bounds[t], bounds[t + 1])

        return self.spark.range(0, len(bounds) - 1, 1, len(bounds) - 1).mapInArrow(run, schema)

    def weighed(self, known: DataFrame) -> DataFrame:
        """known (left_id, right_id, l, r) of those that share a block, with w."""
        sent = self.sent
        run = lambda batches: (_gold(Sent(**sent.value), b) for b in batches)
        return known.select("left_id", "right_id", "l", "r").mapInArrow(run, "left_id long, right_id long, l long, r long, w array<double>")

    def kept_by_mean(self) -> dict[tuple[int, str], int]:
        """Of scheme and algorithm the pairs kept."""
        sums = self._pass(_above, "scheme int, wep long, wnp long, rewnp long").groupBy("scheme").agg(*[F.sum(c).alias(a) for a, c in (("WEP", "wep"), ("WNP", "wnp"), ("ReWNP", "rewnp"))])
        return {(r["scheme"], a): int(r[a]) for r in sums.collect() for a in ("WEP", "WNP", "ReWNP")}

    def own_means(self) -> DataFrame:
        """(kind, mean): of each scheme."""
        codes, g = self.spark.createDataFrame(pa.table({"kind": self.graph.code, "at": np.arange(len(self.graph.code))})), self.sums.where("what = 0")
        lists = g.groupBy(F.col("kind").alias("at")).agg(F.transform(F.sort_array(F.collect_list(F.struct("scheme", "w"))), lambda x: x["w"]).alias("mean"))
        return lists.join(codes, "at").select("kind", "mean")

    def tied(self, scheme: int, weight: float, only: int | None = None) -> DataFrame:
        return self._pass(_of_weight(scheme, weight, only), "l long, r long")
