"""Language-model scoring by prediction by partial matching over bytes.

The model is a trie of byte contexts up to `order`, kept as one table of
(context, symbol) counts per order. A symbol is coded in the longest context
that was seen; where that context never had the symbol, an escape (every distinct
symbol gives half a count to it) leads to the next shorter one, in which the
symbols of the longer one are excluded. Below order 0 the bytes
left are equally likely.

Counts of a corpus (pretrained) are gathered by packed partial counts and stay
whole, dealt by the last bytes of the context, so that one shard has every
longer context that ends in them; the few shorter contexts go to all shards.
What a byte costs depends on its code alone: the costs of the commonest codes
are broadcast, the others are asked of their shards. For streams that learn as
they go (adaptive) there is AdaptiveModel.

A text is coded as its lower-cased words, each followed by a space, then a
line end: the tokens that the base measure counts.

Defined results
    null and empty texts are the end alone. Without training rows every byte
    costs log10(256) and the base is uniform over what it has: one unseen token.
    Repeated rows count as often as they stand. Rows with equal ids are scored
    each by itself.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blockloom.llm.textbytes import flat, give_back, lower, pieces, slice_prints, words
from blockloom.scratch import stage

ORDER = 5
DISCOUNT = 0.5
HOT_CODES = 2_000_000
HOT_WORDS = 1 << 19
DEALT_BY = 3
ASKED_BYTES = 96 << 20
PART_BYTES = 12 << 20
END_WORD = np.uint64(0x5EED5EED5EED5EED)
SPACE, END = 32, 10


def coded(buf: np.ndarray, offsets: np.ndarray, order: int):
    """(stream, which of its places are coded, row of each place): `order` line ends stand before each text."""
    low = lower(buf)
    s, e, row = words(low, offsets)
    n = len(offsets) - 1
    size = e - s
    n_words = np.bincount(row, minlength=n)
    n_bytes = np.bincount(row, weights=size, minlength=n).astype(np.int64)
    each = n_bytes + n_words + order + 1
    stream = np.full(int(each.sum()), END, np.uint8)
    upto = np.cumsum(size)
    to = (upto - size) + np.arange(len(s)) + row * (order + 1) + order
    shift = np.repeat(to - s, size)
    src = np.repeat(s - (upto - size), size) + np.arange(upto[-1] if len(upto) else 0)
    stream[src + shift] = low[src]
    stream[to + size] = SPACE
    starts = np.cumsum(each) - each
    live = np.ones(len(stream), bool)
    live[(starts[:, None] + np.arange(order)).ravel()] = False
    return stream, live, np.repeat(np.arange(n), each), (s, e, row)


def codes(stream: np.ndarray, order: int) -> np.ndarray:
    """Context and symbol of each place as one number: the symbol in the lowest byte, then the bytes before it."""
    out = stream.astype(np.uint64)
    for k in range(1, order + 1):
        out[k:] |= stream[:-k].astype(np.uint64) << np.uint64(8 * k)
    return out


def cut_code(code: np.ndarray, order: int) -> np.ndarray:
    return code & np.uint64((1 << (8 * (order + 1))) - 1)


def word_block(words_: np.ndarray, blocks: int) -> np.ndarray:
    return ((words_ * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(40)) % np.uint64(blocks)).astype(np.int64)


def gram_block(code: np.ndarray, order: int, blocks: int) -> np.ndarray:
    """The shard of each code: by the last bytes of its context."""
    return word_block((code >> np.uint64(8)) & np.uint64((1 << (8 * min(order, DEALT_BY))) - 1), blocks)


class Table:
    """Open-addressed map from codes to float values and a row number."""

    def __init__(self, keys: np.ndarray, **values: np.ndarray):
        bits = max(4, int(max(1, len(keys)) * 1.4).bit_length())
        self.shift = np.uint64(64 - bits)
        size = 1 << bits
        self.keys = np.full(size, np.uint64(0xFFFFFFFFFFFFFFFF))
        self.at = np.zeros(size, np.int32)
        left, spot = np.arange(len(keys)), self.spot(keys)
        while len(left):
            free = self.keys[spot] == np.uint64(0xFFFFFFFFFFFFFFFF)
            # of several that want one free place the first gets it
            _, first = np.unique(spot[free], return_index=True)
            won = np.flatnonzero(free)[first]
            self.keys[spot[won]] = keys[left[won]]
            self.at[spot[won]] = left[won]
            rest = np.ones(len(left), bool)
            rest[won] = False
            left, spot = left[rest], (spot[rest] + 1) & (size - 1)
        self.values = values

    def spot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Row of each key, or -1."""
        out = np.full(len(keys), -1, np.int32)
        size = len(self.keys)
        spot = self.spot(keys)
        got = self.keys[spot]
        hit = got == keys
        out[hit] = self.at[spot[hit]]
        todo = np.flatnonzero(~hit & (got != np.uint64(0xFFFFFFFFFFFFFFFF)))
        while len(todo):
            spot_ = (spot[todo] + 1) & (size - 1)
            spot[todo] = spot_
            got = self.keys[spot_]
            hit = got == keys[todo]
            out[todo[hit]] = self.at[spot_[hit]]
            todo = todo[~hit & (got != np.uint64(0xFFFFFFFFFFFFFFFF))]
        return out


class Model:
    """A frozen model from counts of (context, symbol) at the highest order.

    low: (order, keys, counts) where the counts are of one shard; from that order down they are those of all shards.
    """

    def __init__(self, keys: np.ndarray, counts: np.ndarray, order: int, low: tuple[int, np.ndarray, np.ndarray] | None = None):
        self.order = order
        tables = {order: (keys, counts)}
        for k in range(order - 1, -1, -1):
            tables[k] = low[1:] if low and low[0] == k else _merge(cut_code(tables[k + 1][0], k), tables[k + 1][1])
        self.levels = []
        for k in range(order + 1):
            key, c = tables[k]
            ctx, back = np.unique(key >> np.uint64(8), return_inverse=True)
            total = np.bincount(back, weights=c, minlength=len(ctx)) if len(key) else np.zeros(0)
            kinds = np.bincount(back, minlength=len(ctx)).astype(float) if len(key) else np.zeros(0)
            mass = np.zeros(len(ctx))
            if k and len(key):  # of the next shorter context, what the symbols seen here hold
                lower_key, lower_c = tables[k - 1]
                at = np.searchsorted(lower_key, cut_code(key, k - 1))
                mass = np.bincount(back, weights=lower_c[np.minimum(at, len(lower_c) - 1)], minlength=len(ctx))
            direct = np.log10((c - DISCOUNT) / total[back]) if len(key) else np.zeros(0)
            self.levels.append({"codes": Table(key), "count": c.astype(float), "direct": direct, "contexts": Table(ctx), "total": total, "kinds": kinds, "mass": mass})

    def cost(self, stream: np.ndarray, live: np.ndarray) -> np.ndarray:
        """log10 probability of each coded place (0 elsewhere)."""
        out = np.zeros(len(stream))
        out[live] = self.cost_of(codes(stream, self.order)[live])
        return out

    def cost_of(self, code: np.ndarray) -> np.ndarray:
        """log10 probability of the symbol of each code."""
        out = np.zeros(len(code))
        todo = np.arange(len(code))
        seen = np.full(len(todo), -1, np.int64)  # the context of one order more, where it was seen
        for k in range(self.order, -1, -1):
            if not len(todo):
                return out
            level = self.levels[k]
            mine = cut_code(code[todo], k)
            at = level["codes"].find(mine)
            hit = at >= 0
            fresh = hit & (seen < 0)
            out[todo[fresh]] += level["direct"][at[fresh]]
            rest = np.flatnonzero(~fresh)
            if not len(rest):
                return out
            ctx = level["contexts"].find(mine[rest] >> np.uint64(8))
            known = ctx >= 0
            total = np.where(known, level["total"][ctx], 0) if len(level["total"]) else np.zeros(len(ctx))
            kinds = np.where(known, level["kinds"][ctx], 0) if len(level["kinds"]) else np.zeros(len(ctx))
            up = seen[rest]
            if k < self.order and len(self.levels[k + 1]["mass"]):
                above = self.levels[k + 1]
                total = total - np.where(up >= 0, above["mass"][up], 0)
                kinds = kinds - np.where(up >= 0, above["kinds"][up], 0)
            found = hit[rest]
            out[todo[rest[found]]] += np.log10((level["count"][at[rest[found]]] - DISCOUNT) / total[found])
            gone = ~found & (kinds > 0)
            out[todo[rest[gone]]] += np.log10(DISCOUNT * kinds[gone] / total[gone])
            todo, seen = todo[rest[~found]], ctx[~found].astype(np.int64)
        left = 256 - (self.levels[0]["kinds"][0] if len(self.levels[0]["kinds"]) else 0)
        out[todo] -= np.log10(left)
        return out


class AdaptiveModel:
    """The same coding, learning each byte after coding it."""

    def __init__(self, order: int = ORDER):
        self.order, self.nodes = order, {}

    def score(self, stream: bytes) -> float:
        """log10 probability of stream; its bytes are learnt."""
        total = 0.0
        for i, symbol in enumerate(stream):
            excluded: set[int] = set()
            for k in range(min(self.order, i), -1, -1):
                node = self.nodes.get(stream[i - k : i])
                if not node:
                    continue
                left = {s: c for s, c in node.items() if s not in excluded}
                whole = sum(left.values())
                if symbol in left:
                    total += np.log10((left[symbol] - DISCOUNT) / whole)
                    break
                if left:
                    total += np.log10(DISCOUNT * len(left) / whole)
                excluded |= node.keys()
            else:
                total -= np.log10(256 - len(excluded))
            for k in range(min(self.order, i) + 1):
                node = self.nodes.setdefault(stream[i - k : i], {})
                node[symbol] = node.get(symbol, 0) + 1
        return float(total)


def _merge(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(keys):
        return keys, np.empty(0, np.int64)
    order_ = np.argsort(keys)
    keys = keys[order_]
    first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    return keys[first], np.add.reduceat(counts[order_], first)


def _gather(order: int, word_blocks: int, gram_blocks: int):
    """Packed partial counts: (block, keys, counts); words in the first blocks, byte strings behind them."""

    def run(batches):
        held = {"w": [], "g": []}
        size = docs = 0

        def flush():
            nonlocal docs
            for kind, blocks, base in (("w", word_blocks, 0), ("g", gram_blocks, word_blocks)):
                if not held[kind]:
                    continue
                keys, counts = _merge(*(np.concatenate(x) for x in zip(*held[kind], strict=True)))
                if kind == "w" and docs:
                    keys, counts = np.append(keys, END_WORD), np.append(counts, docs)
                    docs = 0
                block = word_block(keys, blocks) if kind == "w" else gram_block(keys, order, blocks)
                order_ = np.argsort(block, kind="stable")
                cuts = np.searchsorted(block[order_], np.arange(blocks + 1))
                rows = [(base + b, keys[m].tobytes(), counts[m].astype(np.int64).tobytes()) for b in range(blocks) if len(m := order_[cuts[b] : cuts[b + 1]])]
                held[kind].clear()
                yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), *[pa.array([r[i] for r in rows], pa.binary()) for i in (1, 2)]], ["block", "keys", "counts"])

        for batch in batches:
            buf, offsets = flat(batch.column("text"))
            for lo, hi in pieces(offsets):
                b, o = buf[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                stream, live, _, (s, e, _) = coded(b, o, order)
                held["g"].append(np.unique(codes(stream, order)[live], return_counts=True))
                held["w"].append(np.unique(slice_prints(lower(b), s, e), return_counts=True))
                docs += hi - lo
                size += len(b)
                if size > PART_BYTES:
                    yield from flush()
                    size = 0
        yield from flush()
        give_back()

    return run


def _summed(pdf: pd.DataFrame) -> pd.DataFrame:
    keys, counts = _merge(np.concatenate([np.frombuffer(x, np.uint64) for x in pdf["keys"]]), np.concatenate([np.frombuffer(x, np.int64) for x in pdf["counts"]]))
    return pd.DataFrame({"block": [pdf["block"].iloc[0]], "keys": [keys.tobytes()], "counts": [counts.tobytes()], "distinct": [len(keys)], "total": [int(counts.sum())]})


def _top(n: int):
    def run(batches):
        for pdf in batches:
            out = []
            for k, c in zip(pdf["keys"], pdf["counts"], strict=True):
                keys, counts = np.frombuffer(k, np.uint64), np.frombuffer(c, np.int64)
                best = np.argsort(-counts, kind="stable")[:n]
                out.append((keys[best].tobytes(), counts[best].tobytes()))
            yield pd.DataFrame(out, columns=["keys", "counts"])

    return run


def _top_costs(share: float):
    """The commonest codes of each shard with their costs; their contexts are whole there."""

    def run(batches):
        for pdf in batches:
            out = []
            for k, c in zip(pdf["keys"], pdf["counts"], strict=True):
                keys, counts = np.frombuffer(k, np.uint64), np.frombuffer(c, np.int64)
                _, back = np.unique(keys >> np.uint64(8), return_inverse=True)
                cost = np.log10((counts - DISCOUNT) / np.bincount(back, weights=counts)[back])
                best = np.argsort(-counts, kind="stable")[: int(share * len(keys))]
                out.append((keys[best].tobytes(), cost[best].tobytes()))
            yield pd.DataFrame(out, columns=["keys", "costs"])

    return run


def _shorter(grams: DataFrame, order: int) -> tuple[int, np.ndarray, np.ndarray] | None:
    """Counts over all shards of the longest contexts that shards share: of DEALT_BY - 1 bytes."""
    k = min(order, DEALT_BY) - 1
    if k < 0:
        return None

    def cut_down(batches):
        for pdf in batches:
            for key, c in zip(pdf["keys"], pdf["counts"], strict=True):
                key, c = _merge(cut_code(np.frombuffer(key, np.uint64), k), np.frombuffer(c, np.int64))
                yield pd.DataFrame({"code": key.astype(np.int64), "n": c})

    got = grams.select("keys", "counts").mapInPandas(cut_down, "code long, n long").groupBy("code").agg(F.sum("n").alias("n")).toPandas().sort_values("code")
    return k, got["code"].to_numpy(np.int64).astype(np.uint64), got["n"].to_numpy(np.int64)


def score_corpus(docs: DataFrame, held_out: Column, id_col: str = "doc_id", text_col: str = "text", order: int = ORDER, hot_codes: int = HOT_CODES, hot_words: int = HOT_WORDS) -> DataFrame:
    """One row per input row: id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    The model and the base learn from the rows where held_out is false. hot_codes and hot_words
    say how many are broadcast; the result is the same for any.
    """
    spark = docs.sparkSession
    size = docs.agg(F.sum(F.octet_length(text_col))).first()[0] or 0
    word_blocks, gram_blocks = max(4, size // (24 << 20) + 1), max(4, size // (64 << 20) + 1)
    train = docs.where(~held_out).select(F.col(text_col).alias("text"))
    counted = train.mapInArrow(_gather(order, word_blocks, gram_blocks), "block int, keys binary, counts binary").groupBy("block").applyInPandas(_summed, "block int, keys binary, counts binary, distinct long, total long")
    counted = stage(counted, "lm_counts")
    vocabulary = counted.where(F.col("block") < word_blocks)
    v, n = vocabulary.agg(F.sum("distinct"), F.sum("total")).first()
    v, n = v or 0, n or 0
    hot = vocabulary.select("keys", "counts").mapInPandas(_top(-(-hot_words // word_blocks)), "keys binary, counts binary").toPandas()
    hot_keys = np.concatenate([np.empty(0, np.uint64), *[np.frombuffer(x, np.uint64) for x in hot["keys"]]])
    hot_counts = np.concatenate([np.empty(0, np.int64), *[np.frombuffer(x, np.int64) for x in hot["counts"]]])
    grams = counted.where(F.col("block") >= word_blocks)
    distinct = grams.agg(F.sum("distinct")).first()[0] or 0
    low = _shorter(grams, order)
    top = grams.select("keys", "counts").mapInPandas(_top_costs(min(1.0, hot_codes / max(1, distinct))), "keys binary, costs binary").toPandas()
    top_codes = np.concatenate([np.empty(0, np.uint64), *[np.frombuffer(x, np.uint64) for x in top["keys"]]])
    top_costs = np.concatenate([np.empty(0), *[np.frombuffer(x, np.float64) for x in top["costs"]]])
    shared = spark.sparkContext.broadcast((Table(top_codes), top_costs, Table(hot_keys), hot_counts))
    shared_low = spark.sparkContext.broadcast(low)
    del top, hot
    slim = docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).cast("long").alias("id"), held_out.alias("held_out"), F.col(text_col).alias("text"))

    def score(batches):
        top, costs, table, counts = shared.value
        for batch in batches:
            row = batch.column("row").to_numpy()
            buf, offsets = flat(batch.column("text"))
            for lo, hi in pieces(offsets):
                b, o = buf[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                stream, live, at, (s, e, of) = coded(b, o, order)
                m = hi - lo
                code, of_code = codes(stream, order)[live], at[live]
                found = top.find(code)
                known = found >= 0
                lm = np.bincount(of_code[known], weights=costs[found[known]], minlength=m)
                code, of_code = code[~known], of_code[~known]
                w = slice_prints(lower(b), s, e)
                w, of = np.append(w, np.full(m, END_WORD)), np.append(of, np.arange(m))
                found = table.find(w)
                known = found >= 0
                base = np.bincount(of[known], weights=np.log10(counts[found[known]] + 0.5), minlength=m)
                n_known = np.bincount(of[known], minlength=m)
                z = [None] * m
                yield _scored([-1] * m, row[lo:hi], batch.column("id").slice(lo, m), batch.column("held_out").slice(lo, m), np.bincount(of, minlength=m), n_known, base, lm, z, z, z)
                # The rest of the words and codes goes to where their counts are.
                mine, of = w[~known], of[~known]
                block = np.concatenate([word_block(mine, word_blocks), word_blocks + gram_block(code, order, gram_blocks)])
                mine, of = np.concatenate([mine, code]), np.concatenate([of, of_code])
                if len(mine):
                    order_ = np.argsort(block, kind="stable")
                    used, cuts = np.unique(block[order_], return_index=True)
                    parts = np.split(order_, cuts[1:])
                    j, zero = len(parts), np.zeros(len(parts))
                    yield _scored(used, np.full(j, row[lo]), pa.nulls(j, pa.int64()), pa.nulls(j, pa.bool_()), zero.astype(np.int64), zero.astype(np.int64), zero, zero,
                                  [mine[p].tobytes() for p in parts], [of[p].astype(np.int32).tobytes() for p in parts], [row[lo:hi].tobytes()] * j)

    schema = "block int, row long, id long, held_out boolean, n_tokens long, n_known long, base double, lm double, words binary, of binary, rows binary"
    passed = stage(slim.mapInArrow(score, schema), "lm_scores")

    def look(asked: pd.DataFrame, table: pd.DataFrame) -> pd.DataFrame:
        keys = np.concatenate([np.empty(0, np.uint64), *[np.frombuffer(x, np.uint64) for x in table["keys"]]])
        counts = np.concatenate([np.empty(0, np.int64), *[np.frombuffer(x, np.int64) for x in table["counts"]]])
        words_ = len(asked) and asked["block"].iloc[0] < word_blocks
        model = Model(keys, counts, order, shared_low.value) if len(asked) and not words_ else None
        out = []
        for w, of, rows in zip(asked["words"], asked["of"], asked["rows"], strict=True):
            w, of, rows = np.frombuffer(w, np.uint64), np.frombuffer(of, np.int32), np.frombuffer(rows, np.int64)
            used, back = np.unique(of, return_inverse=True)
            known, base, lm = np.zeros(len(used), np.int64), np.zeros(len(used)), np.zeros(len(used))
            if words_:
                c = np.zeros(len(w), np.int64)
                if len(keys):
                    at = np.minimum(np.searchsorted(keys, w), len(keys) - 1)
                    c = np.where(keys[at] == w, counts[at], 0)
                known, base = np.bincount(back, weights=c > 0).astype(np.int64), np.bincount(back, weights=np.log10(c + 0.5))
            else:
                lm = np.bincount(back, weights=model.cost_of(w))
            out.append((rows[0], rows[used].tobytes(), known.tobytes(), base.tobytes(), lm.tobytes()))
        del model
        give_back()
        return pd.DataFrame({"piece": np.array([x[0] for x in out], np.int64), **{k: pd.Series([x[i] for x in out], dtype=object) for i, k in enumerate(("rows", "known", "base", "lm"), 1)}})

    def add_up(parts: pd.DataFrame) -> pd.DataFrame:
        """The sums of all blocks for the rows of one piece of text."""
        cat = lambda c, t: np.concatenate([np.frombuffer(x, t) for x in parts[c]])
        used, back = np.unique(cat("rows", np.int64), return_inverse=True)
        return pd.DataFrame({"row": used, "k2": np.bincount(back, weights=cat("known", np.int64)).astype(np.int64), "b2": np.bincount(back, weights=cat("base", np.float64)), "l2": np.bincount(back, weights=cat("lm", np.float64))})

    # What is asked of one block is dealt to several tasks where it is much.
    asked = passed.where("block >= 0")
    most = asked.groupBy("block").agg(F.sum(F.octet_length("words")).alias("b")).agg(F.max("b")).first()[0] or 0
    parts = most // ASKED_BYTES + 1
    asked = asked.select("block", F.pmod(F.xxhash64("row"), F.lit(parts)).alias("part"), "words", "of", "rows")
    tables = counted.select("block", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(parts - 1).cast("long"))).alias("part"), "keys", "counts")
    rare = asked.groupBy("block", "part").cogroup(tables.groupBy("block", "part")).applyInPandas(look, "piece long, rows binary, known binary, base binary, lm binary")
    rare = rare.groupBy("piece").applyInPandas(add_up, "row long, k2 long, b2 double, l2 double")
    whole = float(np.log10(n + 0.5 * (v + 1)))
    out = passed.where("block < 0").join(rare, "row", "left")
    return out.select(
        F.col("id").alias(id_col), "held_out", "n_tokens", (F.col("n_known") + F.coalesce("k2", F.lit(0))).alias("n_known"), F.lit(n).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("b2", F.lit(0.0)) - F.col("n_tokens") * F.lit(whole)).alias("base_score"), (F.col("lm") + F.coalesce("l2", F.lit(0.0))).alias("score"),
    )


def _scored(block, row, id_, held, n_tokens, n_known, base, lm, words_, of, rows) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [pa.array(block, pa.int32()), pa.array(row, pa.int64()), id_, held, pa.array(n_tokens, pa.int64()), pa.array(n_known, pa.int64()), pa.array(base, pa.float64()), pa.array(lm, pa.float64()), pa.array(words_, pa.binary()), pa.array(of, pa.binary()), pa.array(rows, pa.binary())],
        ["block", "row", "id", "held_out", "n_tokens", "n_known", "base", "lm", "words", "of", "rows"],
    )
