"""Exact n-gram Jaccard join by blocked sparse products of the document by n-gram matrix.

1. Every document's distinct shingles are fingerprinted (64 bits). Equal sets
   are found by the fingerprint of the set. Each task also names the shingles
   that recur within it; the most frequent of all form a bounded "common" list.
2. All shingles have one order: common ones last, else by fingerprint. A linked
   pair shares a shingle among the first n - ceil(t n) + 1 of both (its prefix).
   Prefixes are cut into column blocks by fingerprint; a task holds the
   document by n-gram entries of one block, from which overlap counts of pairs
   are accumulated. Counts are summed over blocks, and pairs that can't reach
   the overlap their sizes ask for are discarded. Shingles with many documents
   make no pairs: they only tie their documents together.
3. Candidates form components. In each, the product of whole rows gives exact
   overlaps; large components are cut into tiles bounded in documents and
   shingles, and only tiles of neighbouring size bands meet. Documents that
   link with one pivot don't meet each other again. A tile task returns a
   spanning forest of its links: as many rows as documents, not as pairs.
4. The components of these links are the result.

Defined results
    null text and text without words: an empty set, linked with nothing, its
    own component. Fewer words than the width: the whole sequence is one
    shingle. Equal sets link. Rows with equal ids are one document. A null id
    is treated as the smallest long. Empty input gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockloom.llm.textbytes import flat, give_back, mixed, pieces, shingles
from blockloom.operators.components import components
from blockloom.scratch import stage

WIDTH, PERCENT = 5, 75
#: A task names the shingles that so many unlike documents of a window have; those named for so many documents in all, the commonest first, are listed.
COMMON_LOCAL, COMMON_LEAST, COMMON_MAX = 2, 8, 500_000
WINDOW_BYTES = 16 << 20
LONG_LIST = 96
TILE = 2048
TILE_GRAMS = 2_000_000
PIVOTS = 4
#: Up to so many edges, 16 bytes each, are settled by one task instead of in rounds, with the same result.
ONE_TASK_EDGES = 500_000
SALTS = 32
BLOCK_ENTRIES = 2_000_000


def _need(n, percent: int):
    return (percent * n + 99) // 100


def set_print(s: np.ndarray) -> tuple[int, int]:
    """Two 64-bit fingerprints of a set of fingerprints."""
    a, b = mixed(s).sum(dtype=np.uint64), mixed(s * np.uint64(0x9E3779B97F4A7C15)).sum(dtype=np.uint64)
    return int(a.view(np.int64)), int(b.view(np.int64))


def _sets(batches, width, carry: str | None = None):
    """Yields (ids, sets, bytes of text or the column `carry`) for pieces of Arrow batches with columns id, text."""
    for batch in batches:
        ids = batch.column("id").to_numpy(zero_copy_only=False)
        buf, offsets = flat(batch.column("text"))
        for lo, hi in pieces(offsets):
            yield ids[lo:hi], shingles(buf[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], width), batch.column(carry).slice(lo, hi - lo) if carry else int(offsets[hi] - offsets[lo])


def _slim(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(-(1 << 63))).alias("id"), F.col(text_col).alias("text"))


def _first_pass(width: int):
    """Rows (kind 0: id, n, two fingerprints of the set) and (kind 1: shingle, times in this task)."""

    def run(batches):
        seen, held, size = set(), [], 0

        def common():
            if held:
                u, c = np.unique(np.concatenate(held), return_counts=True)
                u, c = u[c >= COMMON_LOCAL], c[c >= COMMON_LOCAL]
                if len(u):
                    z = np.zeros(len(u), np.int64)
                    yield _batch(np.ones(len(u), np.int8), u.view(np.int64), c.astype(np.int64), z, z)
                held.clear()

        for ids, sets, n_bytes in _sets(batches, width):
            prints = [set_print(s) for s in sets]
            for s, p in zip(sets, prints, strict=True):
                if p not in seen:
                    seen.add(p)
                    held.append(s)
            fp = np.array(prints, np.int64).reshape(-1, 2)
            yield _batch(np.zeros(len(ids), np.int8), ids.astype(np.int64), np.array([len(s) for s in sets], np.int64), fp[:, 0], fp[:, 1])
            size += n_bytes
            if size > WINDOW_BYTES:
                yield from common()
                seen.clear()
                size = 0
        yield from common()

    return run


def _batch(kind, *cols) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(kind), *[pa.array(c) for c in cols]], ["kind", "a", "b", "c", "d"])


def _postings(common: np.ndarray, blocks: int, width: int, percent: int):
    """Rows (block, nodes, entries): the prefix entries of one piece of text in one column block, packed."""

    def run(batches):
        for ids, sets, _ in _sets(batches, width):
            local, rows, hashes, heavy, nodes = {}, [], [], [], []
            for i, s in zip(ids, sets, strict=True):
                n = len(s)
                if not n:
                    continue
                p = set_print(s)
                if p in local:  # copies within this piece are one node, the least id
                    nodes[local[p]][0] = min(nodes[local[p]][0], int(i))
                    continue
                k = local[p] = len(nodes)
                nodes.append([int(i), n, p[0] ^ p[1]])
                take = n - int(_need(n, percent)) + 1
                if len(common):
                    at = np.minimum(np.searchsorted(common, s), len(common) - 1)
                    is_common = common[at] == s
                    light = s[~is_common][:take]
                    rest = s[is_common][: take - len(light)]
                    s = np.concatenate([light, rest])
                    flag = np.zeros(len(s), bool)
                    flag[len(light) :] = True
                else:
                    s = s[:take]
                    flag = np.zeros(len(s), bool)
                hashes.append(s)
                heavy.append(flag)
                rows.append(np.full(len(s), k, np.int32))
            if not nodes:
                continue
            h, f, r = np.concatenate(hashes), np.concatenate(heavy), np.concatenate(rows)
            block = (h % np.uint64(blocks)).astype(np.int32)
            order = np.argsort(block, kind="stable")
            table = np.array(nodes, np.int64)
            cuts = np.searchsorted(block[order], np.arange(blocks + 1))
            out = []
            for b in range(blocks):
                mine = order[cuts[b] : cuts[b + 1]]
                if len(mine):
                    used, back = np.unique(r[mine], return_inverse=True)
                    out.append((b, table[used].tobytes(), h[mine].tobytes(), back.astype(np.int32).tobytes(), f[mine].tobytes()))
            cols = list(zip(*out, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int32()), *[pa.array(c, pa.binary()) for c in cols[1:]]], ["block", "nodes", "hashes", "rows", "heavy"])

    return run


def _pair_up(lists: np.ndarray, starts: np.ndarray, lengths: np.ndarray, sizes: np.ndarray, percent: int):
    """Yields (a, b) of all pairs of each list whose sizes allow a link."""
    for length in np.unique(lengths):
        mine = starts[lengths == length]
        i, j = np.triu_indices(length, 1)
        step = max(1, 4_000_000 // len(i))
        for k in range(0, len(mine), step):
            m = lists[mine[k : k + step, None] + np.arange(length)]
            a, b = m[:, i].ravel(), m[:, j].ravel()
            lo, hi = np.minimum(sizes[a], sizes[b]), np.maximum(sizes[a], sizes[b])
            ok = 100 * lo >= percent * hi
            yield a[ok], b[ok]


def _block_product(percent: int):
    """Candidate pairs of one column block: (a, b, na, nb, shared); shared 0 for ties through a long list."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        base, tables, rows = 0, [], []
        for t, r in zip(pdf["nodes"], pdf["rows"], strict=True):
            table = np.frombuffer(t, np.int64).reshape(-1, 3)
            tables.append(table)
            rows.append(np.frombuffer(r, np.int32).astype(np.int64) + base)
            base += len(table)
        table, rows = np.concatenate(tables), np.concatenate(rows)
        hashes = np.concatenate([np.frombuffer(x, np.uint64) for x in pdf["hashes"]])
        heavy = np.concatenate([np.frombuffer(x, bool) for x in pdf["heavy"]])
        # Equal sets from different pieces are one node, the least id.
        order = np.lexsort((table[:, 0], table[:, 1], table[:, 2]))
        new = np.ones(len(order), bool)
        new[1:] = (np.diff(table[order, 2]) != 0) | (np.diff(table[order, 1]) != 0)
        node = np.empty(len(order), np.int64)
        node[order] = np.cumsum(new) - 1
        ids, sizes = table[order[new], 0], table[order[new], 1]
        entry = node[rows]
        order = np.lexsort((entry, hashes))
        h, e, f = hashes[order], entry[order], heavy[order]
        keep = np.ones(len(h), bool)
        keep[1:] = (h[1:] != h[:-1]) | (e[1:] != e[:-1])
        h, e, f = h[keep], e[keep], f[keep]
        starts = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.empty(0, np.int64)
        lengths = np.diff(np.append(starts, len(h)))
        long = (lengths > 1) & (f[starts] | (lengths > LONG_LIST))
        short = (lengths > 1) & ~long
        n = np.int64(len(ids))
        keys, counts = np.empty(0, np.int64), np.empty(0, np.int64)
        pend = []
        for a, b in _pair_up(e, starts[short], lengths[short], sizes, percent):
            pend.append(np.minimum(a, b) * n + np.maximum(a, b))
            if sum(map(len, pend)) > 4_000_000:
                keys, counts = _count(keys, counts, pend)
        keys, counts = _count(keys, counts, pend)
        ties = _ties(e, starts[long], lengths[long], len(ids))
        a = np.concatenate([keys // max(n, 1), ties[0]])
        b = np.concatenate([keys % max(n, 1), ties[1]])
        c = np.concatenate([counts, np.zeros(len(ties[0]), np.int64)])
        give_back()
        return pd.DataFrame({"a": ids[a], "b": ids[b], "na": sizes[a], "nb": sizes[b], "shared": c})

    return run


def _count(keys, counts, pend):
    if pend:
        new, c = np.unique(np.concatenate(pend), return_counts=True)
        pend.clear()
        all_, back = np.unique(np.concatenate([keys, new]), return_inverse=True)
        counts = np.bincount(back, weights=np.concatenate([counts, c])).astype(np.int64)
        keys = all_
    return keys, counts


def _ties(lists, starts, lengths, n: int):
    """A forest that connects what the lists connect."""
    if not len(starts):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    label = np.arange(n)
    member = np.concatenate([lists[s : s + k] for s, k in zip(starts, lengths, strict=True)])
    owner = np.repeat(np.arange(len(starts)), lengths)
    cut = np.cumsum(lengths) - lengths
    while True:
        least = np.minimum.reduceat(label[member], cut)
        new = label.copy()
        np.minimum.at(new, member, least[owner])
        new = new[new]
        if (new == label).all():
            break
        label = new
    used = np.unique(member)
    used = used[label[used] != used]
    return label[used], used


def overlaps(left: list[np.ndarray], right: list[np.ndarray] | None) -> np.ndarray:
    """Exact overlap counts of left x right (left x left where right is None).

    Shingles of many rows go through dense products of column slabs, the
    others through the pairs of their posting lists.
    """
    sets = left if right is None else left + right
    n, m = len(left), len(left) if right is None else len(right)
    out = np.zeros((n, m), np.float32)
    h = np.concatenate(sets)
    row = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    order = np.argsort(h, kind="stable")
    h, row = h[order], row[order]
    starts = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
    lengths = np.diff(np.append(starts, len(h)))
    dense = np.flatnonzero(lengths >= 24)
    for k in range(0, len(dense), 1024):
        cols = dense[k : k + 1024]
        a = np.zeros((len(sets), len(cols)), np.float32)
        where = np.concatenate([row[starts[c] : starts[c] + lengths[c]] for c in cols])
        a[where, np.repeat(np.arange(len(cols)), lengths[cols])] = 1
        out += a[:n] @ (a if right is None else a[n:]).T
    for length in np.unique(lengths[(lengths > 1) & (lengths < 24)]):
        at = starts[lengths == length]
        i, j = np.triu_indices(length, 1)
        for k in range(0, len(at), max(1, 2_000_000 // len(i))):
            mm = row[at[k : k + max(1, 2_000_000 // len(i)), None] + np.arange(length)]
            a, b = mm[:, i].ravel(), mm[:, j].ravel()
            if right is not None:
                ok = (a < n) & (b >= n)
                a, b = a[ok], b[ok] - n
            flat_ = a * np.int64(m) + b
            if len(flat_) * 8 > out.size:
                out += np.bincount(flat_, minlength=out.size).reshape(out.shape)
            else:
                u, c = np.unique(flat_, return_counts=True)
                out.reshape(-1)[u] += c
    if right is None:
        upper = np.triu(out, 1)
        out = upper + upper.T
    return out


def _least(linked: np.ndarray, label: np.ndarray, none: int) -> np.ndarray:
    """Of each row the least label among its links."""
    label = label.astype(np.int32)
    return np.concatenate([np.where(linked[k : k + 256], label[None, :], none).min(axis=1) for k in range(0, len(linked), 256)])


def forest(left_ids, left, right_ids, right, percent: int):
    """(a, b) edges that connect what the links between left and right (or within left) connect."""
    n = len(left)
    ln = np.array([len(s) for s in left], np.float64)
    rn = ln if right is None else np.array([len(s) for s in right], np.float64)
    if n == 0 or len(rn) == 0:
        return []
    c = overlaps(left, right)
    linked = c > 0
    for k in range(0, n, 256):  # a few rows at a time: the bounds are doubles
        linked[k : k + 256] &= 100 * c[k : k + 256] >= percent * (ln[k : k + 256, None] + rn[None, :] - c[k : k + 256])
    del c
    if right is None:
        np.fill_diagonal(linked, False)
        label = np.arange(n)
        while True:
            near = _least(linked, label, n)
            new = np.minimum(label, near)
            new = np.minimum(new, new[new])
            if (new == label).all():
                break
            label = new
        return [(int(left_ids[i]), int(left_ids[label[i]])) for i in range(n) if label[i] != i]
    la, lb = np.arange(n), np.full(len(rn), n)
    while True:
        nb = np.minimum(lb, _least(linked.T, la, n))
        na = np.minimum(la, _least(linked, nb, n))
        na = np.minimum(na, na[na])
        if (na == la).all() and (nb == lb).all():
            break
        la, lb = na, nb
    return [(int(left_ids[i]), int(left_ids[la[i]])) for i in range(n) if la[i] != i] + [(int(right_ids[j]), int(left_ids[lb[j]])) for j in range(len(rn)) if lb[j] < n]


def _grouped_sets(pdf: pd.DataFrame):
    """(place in pdf, ids, sets) of each component of a task."""
    sets = [np.frombuffer(x, np.uint64) for x in pdf["grams"]]
    ids = pdf["id"].to_numpy()
    for at in pdf.groupby("comp", sort=False).indices.values():
        yield at, ids[at], [sets[i] for i in at]


def _pairs_frame(found, columns=("a", "b")) -> pd.DataFrame:
    give_back()
    return pd.DataFrame(np.array(found, np.int64).reshape(-1, len(columns)), columns=list(columns))


def _tile(percent: int):
    """Links of one tile: within side 0, or between sides 1 and 2."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        found, side = [], pdf["side"].to_numpy()
        for at, ids, sets in _grouped_sets(pdf):
            a, b = np.flatnonzero(side[at] != 2), np.flatnonzero(side[at] == 2)
            pick = lambda m, sets=sets: [sets[i] for i in m]
            found += forest(ids, sets, None, None, percent) if (side[at] == 0).all() else forest(ids[a], pick(a), ids[b], pick(b), percent)
        return _pairs_frame(found)

    return run


def _near_pivots(percent: int):
    """(id, pivot) of one chunk: the first pivot that each document links with; sides: 1 documents, 2 pivots."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        found, side = [], pdf["side"].to_numpy()
        for at, ids, sets in _grouped_sets(pdf):
            docs, pivots = np.flatnonzero(side[at] == 1), np.flatnonzero(side[at] == 2)
            if not len(docs) or not len(pivots):
                continue
            pivots = pivots[np.argsort(ids[pivots])]
            n, m = (np.array([len(sets[i]) for i in x], np.float64) for x in (docs, pivots))
            c = overlaps([sets[i] for i in docs], [sets[i] for i in pivots])
            linked = (100 * c >= percent * (n[:, None] + m[None, :] - c)) & (c > 0) | (ids[docs][:, None] == ids[pivots][None, :])
            near = np.flatnonzero(linked.any(axis=1))
            found += zip(ids[docs][near].tolist(), ids[pivots][linked[near].argmax(axis=1)].tolist(), strict=True)
        return _pairs_frame(found, ("id", "pivot"))

    return run


def _pivots_apart(percent: int):
    """(p1, p2) of the pivots of one component whose distance is over three times that of a link."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        found = []
        for _, ids, sets in _grouped_sets(pdf):
            n = np.array([len(x) for x in sets], np.float64)
            c = overlaps(sets, None)
            far = 100 * c < (3 * percent - 200) * (n[:, None] + n[None, :] - c)
            found += [(ids[i], ids[j]) for i, j in zip(*np.nonzero(far), strict=True) if ids[i] < ids[j]]
        return _pairs_frame(found, ("p1", "p2"))

    return run


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT, tile: int = TILE) -> DataFrame:
    """One row per input row: id, n_shingles, component_id."""
    spark = docs.sparkSession
    slim = _slim(docs, id_col, text_col)
    first = stage(slim.mapInArrow(_first_pass(width), "kind byte, a long, b long, c long, d long"), "shingle_sets")
    sets = first.where("kind = 0").select(F.col("a").alias("id"), F.col("b").alias("n"), F.col("c").alias("p"), F.col("d").alias("q"))
    most = first.where("kind = 1").groupBy("a").agg(F.sum("b").alias("times")).where(F.col("times") >= COMMON_LEAST).orderBy(F.desc("times"), "a").limit(COMMON_MAX)
    common = np.sort(most.select("a").toPandas()["a"].to_numpy(np.int64).view(np.uint64))
    entries = sets.agg(F.sum(F.col("n") * (100 - percent) / 100 + 1)).first()[0] or 0
    blocks = max(4, int(-(-entries // BLOCK_ENTRIES)))
    held = spark.sparkContext.broadcast(common)

    def postings(batches):
        yield from _postings(held.value, blocks, width, percent)(batches)

    packed = slim.mapInArrow(postings, "block int, nodes binary, hashes binary, rows binary, heavy binary")
    pairs = packed.groupBy("block").applyInPandas(_block_product(percent), "a long, b long, na long, nb long, shared long")
    totals = pairs.groupBy("a", "b", "na", "nb").agg(F.sum("shared").alias("shared"), F.min("shared").alias("tie"))
    # A link needs this overlap, and at most `beyond` of it lies outside the two prefixes.
    need = F.expr(f"({percent} * (na + nb) + {99 + percent}) div {100 + percent}")
    beyond = F.expr(f"({percent} * greatest(na, nb) + 99) div 100") - 1
    candidates = stage(totals.where((F.col("tie") == 0) | (F.col("shared") >= need - beyond)).select("a", "b"), "candidate_pairs")
    comps = components(candidates, "a", "b", one_task_up_to=ONE_TASK_EDGES).select(F.col("node").alias("id"), F.col("component").alias("comp"))
    sized = stage(comps.join(sets.groupBy("id").agg(F.max("n").alias("n")), "id"), "candidate_components")
    give_back()
    named = components(stage(_links(slim, sized, width, percent, tile), "links"), "a", "b", one_task_up_to=ONE_TASK_EDGES)
    return _labelled(sets, named, id_col)


def _labelled(sets: DataFrame, named: DataFrame, id_col: str) -> DataFrame:
    """Components of all rows: of a set with copies that of its least id, which alone was compared.

    Copies of one set are dealt to SALTS tasks; rows without words have keys of their own.
    """
    copies = sets.where("n > 0").groupBy("n", "p", "q").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("times")).where("times > 1")
    copies = copies.join(named, F.col("rep") == F.col("node"), "left").select("n", "p", "q", F.coalesce("component", "rep").alias("of_copies"))
    copies = copies.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    rows = sets.withColumns({"salt": F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int"), "p": F.when(F.col("n") > 0, F.col("p")).otherwise(F.col("id"))})
    out = rows.join(copies, ["n", "p", "q", "salt"], "left").join(named.select(F.col("node").alias("id"), "component"), "id", "left")
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.coalesce("of_copies", "component", "id").alias("component_id"))


def _dealt(slim: DataFrame, tasks: DataFrame, width: int) -> DataFrame:
    """tasks (id, comp, task, side) with the shingles of each document, computed once for all its tasks."""
    wanted = tasks.groupBy("id").agg(F.collect_list(F.struct("comp", "task", "side")).alias("at"))

    def shingled(batches):
        for ids, sets, at in _sets(batches, width, "at"):
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), at, pa.array([x.tobytes() for x in sets], pa.binary())], ["id", "at", "grams"])
        give_back()

    kind = dict(wanted.dtypes)["at"]
    known = slim.join(wanted, "id").mapInArrow(shingled, f"id long, at {kind}, grams binary")
    return known.select("id", "grams", F.explode("at").alias("x")).select("x.task", "x.comp", "x.side", "id", "grams")


def _links(slim: DataFrame, sized: DataFrame, width: int, percent: int, tile: int) -> DataFrame:
    """Exact links within candidate components, as forests of tile tasks.

    Components of at most `tile` documents and TILE_GRAMS shingles are one task's work, many a task. In larger
    ones documents first meet a few pivots; those that link with the same pivot are connected and need not
    meet again. The others meet in tiles of chunks of neighbouring size bands. Documents near two pivots of
    which the distance is over 3 times the largest of a link can't link either (Jaccard distance is a metric).
    """
    step = float(np.log(100 / percent))
    banded = sized.withColumn("band", F.floor(F.log(F.greatest("n", F.lit(1))) / step).cast("int"))
    totals = banded.groupBy("comp").agg(F.count(F.lit(1)).alias("docs"), F.sum("n").alias("mass")).withColumn("big", (F.col("docs") > tile) | (F.col("mass") > TILE_GRAMS))
    totals = stage(totals, "component_sizes")
    work, big = totals.agg(F.sum(F.when(~F.col("big"), F.col("mass"))), F.coalesce(F.bool_or("big"), F.lit(False))).first()
    groups = max(1, int((work or 0) // 300_000))
    small = totals.where("not big").select("comp", F.concat(F.lit("s"), F.pmod(F.xxhash64("comp"), F.lit(groups)).cast("string")).alias("task"))
    schema = "a long, b long"
    found = _dealt(slim, banded.join(small, "comp").select("id", "comp", "task", F.lit(0).alias("side")), width).groupBy("task").applyInPandas(_tile(percent), schema)
    if not big:
        return found
    own = banded.join(totals.where("big").select("comp"), "comp", "left_semi")
    rank = F.row_number().over(Window.partitionBy("comp", "band").orderBy(F.xxhash64(F.lit(1), "id"), "id"))
    pivots = stage(own.withColumn("r", rank).where(F.col("r") <= PIVOTS).select("id", "comp", "band"), "pivots")

    def parted(df: DataFrame, *keys: str) -> DataFrame:
        """part: a name of at most `tile` documents and about TILE_GRAMS shingles that agree on keys."""
        n = df.groupBy(*keys).agg(F.greatest(F.ceil(F.count(F.lit(1)) / tile), F.ceil(F.sum("n") / TILE_GRAMS)).cast("int").alias("parts"))
        name = F.concat_ws("_", *keys, F.pmod(F.xxhash64("id"), F.col("parts")))
        return df.join(n, [*keys]).withColumn("part", name)

    first = parted(own, "comp", "band")
    asked = first.select("comp", "band", "part").distinct().join(pivots.select("comp", F.col("band").alias("of"), "id"), "comp").where(F.abs(F.col("band") - F.col("of")) <= 1)
    to_pivots = first.select("id", "comp", F.col("part").alias("task"), F.lit(1).alias("side")).unionByName(asked.select("id", "comp", F.col("part").alias("task"), F.lit(2).alias("side")))
    near = stage(_dealt(slim, to_pivots, width).groupBy("task").applyInPandas(_near_pivots(percent), "id long, pivot long"), "near_pivots")
    together = pivots.select("id", "comp", F.col("comp").cast("string").alias("task"), F.lit(0).alias("side"))
    apart = stage(_dealt(slim, together, width).groupBy("task").applyInPandas(_pivots_apart(percent), "p1 long, p2 long"), "pivots_apart")
    # Documents near no pivot form a class of their own (by a number that no document has).
    classed = own.join(near.groupBy("id").agg(F.min("pivot").alias("pivot")), "id", "left").withColumn("lone", F.col("pivot").isNull()).withColumn("pivot", F.coalesce("pivot", F.lit(0)))
    classed = stage(parted(classed, "comp", "band", "lone", "pivot"), "classes")
    kinds = stage(classed.select("comp", "band", "lone", "pivot", "part").distinct(), "parts")
    x, y = (kinds.select("comp", *[F.col(c).alias(c + k) for c in kinds.columns[1:]]) for k in "12")
    met = x.join(y, "comp").where((F.abs(F.col("band1") - F.col("band2")) <= 1) & (F.col("part1") <= F.col("part2")))
    met = met.where("lone1 or lone2 or pivot1 <> pivot2").withColumns({"p1": F.least("pivot1", "pivot2"), "p2": F.greatest("pivot1", "pivot2")})
    never = met.where("not lone1 and not lone2").join(apart, ["p1", "p2"], "left_semi").select("part1", "part2")
    met = met.select("part1", "part2").join(never, ["part1", "part2"], "left_anti")
    member = lambda part, side: F.struct(F.col(part).alias("part"), F.lit(side).alias("side"))
    sides = F.when(F.col("part1") == F.col("part2"), F.array(member("part1", 0))).otherwise(F.array(member("part1", 1), member("part2", 2)))
    met = met.select(F.concat_ws("-", "part1", "part2").alias("task"), F.explode(sides).alias("x")).select("task", "x.part", "x.side")
    tiles = classed.join(met, "part").select("id", "comp", "task", "side")
    found = found.unionByName(_dealt(slim, tiles, width).groupBy("task").applyInPandas(_tile(percent), schema))
    return found.unionByName(near.where("id <> pivot").select(F.col("id").alias("a"), F.col("pivot").alias("b")))
