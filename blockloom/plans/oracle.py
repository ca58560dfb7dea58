"""The methods as DuckDB SQL, put together from named steps; answers to hold the Spark plans against."""

from __future__ import annotations

SPLIT = r"[^\p{L}\p{N}]+"


def tokens(value: str) -> str:
    return f"list_distinct(list_filter(string_split_regex(lower({value}), '{SPLIT}'), lambda t: t <> ''))"


def qgrams(token: str, q: int) -> str:
    return f"list_transform(range(1, greatest(length({token}) - {q} + 1, 1) + 1), lambda i: substr({token}, i, {q}))"


def suffixes(token: str, least: int) -> str:
    return f"list_transform(range(1, greatest(length({token}) - {least} + 1, 1) + 1), lambda i: substr({token}, i))"


def substrings(token: str, least: int) -> str:
    n = f"length({token})"
    return (f"list_distinct(flatten(list_transform(range(1, greatest({n} - {least} + 1, 1) + 1), lambda i: "
            f"list_transform(range(least({least}, {n}), {n} - i + 2), lambda k: substr({token}, i, k)))))")


DOCS = "SELECT 0 AS side, doc_id AS eid, 'text' AS attr, text AS value FROM documents"
_MONEY = "CAST(CAST({0} AS DECIMAL(18,2)) AS VARCHAR)"


def _columns(source: str, key: str, attrs: dict[str, str], side: int = 0) -> str:
    return " UNION ALL ".join(f"SELECT {side} AS side, CAST({key} AS BIGINT) AS eid, '{a}' AS attr, {e} AS value FROM {source}" for a, e in attrs.items())


CUSTOMERS = _columns("customer JOIN nation ON c_nationkey = n_nationkey", "c_custkey", {"c_name": "c_name", "c_mktsegment": "c_mktsegment", "n_name": "n_name", "c_acctbal": _MONEY.format("c_acctbal")})
SUPPLIERS = _columns("supplier JOIN nation ON s_nationkey = n_nationkey", "s_suppkey", {"s_name": "s_name", "n_name": "n_name", "s_acctbal": _MONEY.format("s_acctbal")})
TWO = "SELECT 0 AS side, item_id AS eid, 'text' AS attr, text AS value FROM benchmark UNION ALL SELECT 1, doc_id, 'text', text FROM documents"
MIRRORED = f"{SUPPLIERS} UNION ALL " + _columns("supplier JOIN nation ON s_nationkey = n_nationkey", "s_suppkey + 1000000", {"s_name": "s_name", "n_name": "n_name"}, 1)
LANGUAGES = "SELECT 0 AS side, item_id AS eid, 'text' AS attr, text AS value FROM benchmark UNION ALL SELECT 1, doc_id, coalesce(lang, 'none'), text FROM documents"
CROSSED = f"{CUSTOMERS} UNION ALL SELECT 1, eid, attr, value FROM ({SUPPLIERS})"


class Steps:
    """A growing WITH list; each method adds steps and leaves the current members in m<n>."""

    def __init__(self, profiles: str, two_sided: bool = False):
        self.two, self.parts, self.n = two_sided, [("v", f"SELECT * FROM ({profiles}) WHERE value IS NOT NULL AND trim(value) <> ''")], 0

    def add(self, name: str, sql: str) -> Steps:
        self.parts.append((name, sql))
        return self

    @property
    def m(self) -> str:
        return f"m{self.n}"

    def card(self) -> str:
        a, b = "count(*) FILTER (WHERE side = 0)", "count(*) FILTER (WHERE side = 1)"
        return f"{a} * {b}" if self.two else "count(*) * (count(*) - 1) // 2"

    def keys(self, extract=None) -> Steps:
        if extract is None:
            return self.add("keys", f"SELECT DISTINCT side, eid, key FROM (SELECT side, eid, unnest({tokens('value')}) AS key FROM v)")
        return self.add("toks", f"SELECT DISTINCT side, eid, tok FROM (SELECT side, eid, unnest({tokens('value')}) AS tok FROM v)").add(
            "keys", f"SELECT DISTINCT side, eid, key FROM (SELECT side, eid, unnest({extract('tok')}) AS key FROM toks)")

    def blocks(self, size_max: int | None = None) -> Steps:
        cap = f" AND count(*) <= {size_max}" if size_max else ""
        self.n += 1
        return self.add(self.m, f"SELECT key AS block_id, side, eid FROM keys WHERE key IN (SELECT key FROM keys GROUP BY key HAVING {self.card()} > 0{cap})")

    def stats(self) -> Steps:
        return self.add(f"s{self.n}", f"SELECT block_id, count(*) FILTER (WHERE side = 0) AS n0, count(*) FILTER (WHERE side = 1) AS n1, count(*) AS size, {self.card()} AS cardinality FROM {self.m} GROUP BY block_id")

    def _settle(self, name: str) -> Steps:
        self.n += 1
        return self.add(self.m, f"SELECT * FROM {name} WHERE block_id IN (SELECT block_id FROM {name} GROUP BY block_id HAVING {self.card()} > 0)")

    def filtered(self, ratio: str) -> Steps:
        m = self.m
        self.stats()
        self.add(f"r{self.n}", f"SELECT block_id, side, eid, row_number() OVER (PARTITION BY side, eid ORDER BY cardinality, block_id) AS place, count(*) OVER (PARTITION BY side, eid) AS n FROM {m} JOIN s{self.n} USING (block_id)")
        self.add(f"f{self.n}", f"SELECT block_id, side, eid FROM r{self.n} WHERE place <= floor(CAST({ratio} AS DECIMAL(6,4)) * n)")
        return self._settle(f"f{self.n}")

    def purged(self, condition: str) -> Steps:
        m = self.m
        self.stats()
        old, self.n = self.n, self.n + 1
        return self.add(self.m, f"SELECT * FROM {m} WHERE block_id IN (SELECT block_id FROM s{old} WHERE {condition.format(m=m)})")

    def windows(self, order: str, w: int) -> Steps:
        kind = "dense_rank()" if order == "block_id" else "row_number()"
        m = self.m
        self.add("ranked", f"SELECT *, {kind} OVER (ORDER BY {order}) AS rank FROM {m}")
        self.add("span", f"SELECT greatest(1, max(rank) - {w - 1}) AS last FROM ranked")
        self.add("win", f"SELECT DISTINCT printf('%012d', k) AS block_id, side, eid FROM (SELECT side, eid, unnest(range(greatest(rank - {w - 1}, 1), least(rank, last) + 1)) AS k FROM ranked, span)")
        return self._settle("win")

    def pairs(self) -> Steps:
        right = "b.side = 1" if self.two else "b.side = 0 AND a.eid < b.eid"
        return self.add("pairs", f"SELECT a.eid AS left_id, b.eid AS right_id, a.block_id FROM {self.m} a JOIN {self.m} b ON a.block_id = b.block_id AND a.side = 0 AND {right}")

    def graph(self) -> Steps:
        self.pairs().stats()
        return self.add("edges", f"SELECT left_id, right_id, count(*) AS shared, round(sum(1.0::DOUBLE / cardinality), 9) AS arcs FROM pairs JOIN s{self.n} USING (block_id) GROUP BY left_id, right_id")

    def mirror_gold(self) -> Steps:
        return self.add("gold", "SELECT s_suppkey AS left_id, s_suppkey + 1000000 AS right_id FROM supplier")

    def weights(self, scheme: str) -> Steps:
        self.graph()
        self.add("own", f"SELECT eid, side, count(*) AS b FROM {self.m} GROUP BY eid, side")
        self.add("ends", "SELECT left_id AS eid FROM edges UNION ALL SELECT right_id FROM edges").add("deg", "SELECT eid, count(*) AS d FROM ends GROUP BY eid")
        js = "shared::DOUBLE / (l.b + r.b - shared)"
        total = f"(SELECT count(DISTINCT block_id) FROM {self.m})::DOUBLE"
        nodes = "(SELECT count(*) FROM deg)::DOUBLE"
        w = {"ARCS": "arcs", "CBS": "shared::DOUBLE", "JS": f"round({js}, 9)", "ECBS": f"round(shared * ln({total} / l.b) * ln({total} / r.b), 9)",
             "EJS": f"round({js} * ln({nodes} / dl.d) * ln({nodes} / dr.d), 9)"}[scheme]
        return self.add("w", f"SELECT left_id, right_id, {w} AS weight FROM edges JOIN own l ON left_id = l.eid JOIN own r ON right_id = r.eid JOIN deg dl ON left_id = dl.eid JOIN deg dr ON right_id = dr.eid")

    def pruned(self, algorithm: str) -> str:
        """The final SELECT."""
        size = f"(SELECT count(*) FROM {self.m})"
        both = "(SELECT *, left_id AS eid FROM w UNION ALL SELECT *, right_id AS eid FROM w)"
        k = f"greatest(1, {size} // (SELECT count(DISTINCT eid) FROM {self.m}) - 1)"
        if algorithm == "CEP":
            return f"SELECT left_id, right_id, weight FROM (SELECT *, row_number() OVER (ORDER BY weight DESC, left_id, right_id) AS r FROM w) WHERE r <= {size} // 2"
        if algorithm in ("CNP", "ReCNP"):
            least = 2 if algorithm == "ReCNP" else 1
            return (f"SELECT left_id, right_id, weight FROM (SELECT *, row_number() OVER (PARTITION BY eid ORDER BY weight DESC, left_id, right_id) AS r FROM {both}) "
                    f"WHERE r <= {k} GROUP BY left_id, right_id, weight HAVING count(*) >= {least}")
        if algorithm == "WEP":
            return "SELECT left_id, right_id, weight FROM w WHERE weight >= (SELECT round(avg(weight), 9) FROM w)"
        self.add("mean", f"SELECT eid, round(avg(weight), 9) AS mean FROM {both} GROUP BY eid")
        how = "AND" if algorithm == "ReWNP" else "OR"
        return f"SELECT left_id, right_id, weight FROM w JOIN mean a ON left_id = a.eid JOIN mean b ON right_id = b.eid WHERE weight >= a.mean {how} weight >= b.mean"

    def gold_near(self, share: str = "0.6") -> Steps:
        """Near copies of one collection, closed."""
        self.add("n_keys", "SELECT eid, count(*) AS n FROM keys GROUP BY eid")
        self.add("near", f"SELECT a.eid AS l, b.eid AS r FROM keys a JOIN keys b ON a.key = b.key AND a.eid <> b.eid JOIN n_keys x ON x.eid = a.eid JOIN n_keys y ON y.eid = b.eid GROUP BY a.eid, b.eid, x.n, y.n HAVING round(count(*)::DOUBLE / (x.n + y.n - count(*)), 9) >= {share}")
        self.add("reach", "SELECT l, r FROM near UNION SELECT reach.l, near.r FROM reach JOIN near ON reach.r = near.l")
        return self.add("gold", "SELECT DISTINCT l AS left_id, r AS right_id FROM reach WHERE l < r")

    def sql(self, select: str) -> str:
        return "WITH RECURSIVE " + ",\n".join(f"{n} AS ({s})" for n, s in self.parts) + "\n" + select

    def members(self) -> str:
        return self.sql(f"SELECT block_id, CAST(side AS INTEGER) AS side, eid FROM {self.m}")


def _detected(s: Steps, m: str) -> str:
    right = 1 if s.two else 0
    return (f"(SELECT count(*) FROM (SELECT DISTINCT g.left_id, g.right_id FROM gold g JOIN {m} a ON a.side = 0 AND a.eid = g.left_id "
            f"JOIN {m} b ON b.side = {right} AND b.eid = g.right_id AND a.block_id = b.block_id))")


def _ratios(s: Steps, comparisons: str, detected: str) -> str:
    every = "count(*) FILTER (WHERE side = 0) * count(*) FILTER (WHERE side = 1)" if s.two else "count(*) * (count(*) - 1) // 2"
    s.add("tot", f"""SELECT {comparisons} AS comparisons, (SELECT count(*) FROM gold) AS gold, {detected} AS detected,
        (SELECT count(*) FROM (SELECT DISTINCT side, eid FROM v)) AS n, (SELECT {every} FROM (SELECT DISTINCT side, eid FROM v)) AS exhaustive""")
    s.add("ratios", "SELECT *, round(coalesce(detected::DOUBLE / nullif(gold, 0), 0), 6) AS pc, round(coalesce(detected::DOUBLE / nullif(comparisons, 0), 0), 6) AS pq, round(1 - coalesce(comparisons::DOUBLE / nullif(exhaustive, 0), 0), 6) AS rr FROM tot")
    return s.sql("SELECT comparisons, gold, detected, n, exhaustive, pc, pq, rr, round(rr * pc, 6) AS alpha, pc > 0.8 AS sufficient FROM ratios")


def _total(s: Steps) -> str:
    return f"(SELECT CAST(coalesce(sum(cardinality), 0) AS BIGINT) FROM s{s.n})"


def effect(s: Steps) -> str:
    """Measures of the current members against gold."""
    s.stats()
    return _ratios(s, _total(s), _detected(s, s.m))


def effect_of_pairs(s: Steps, select: str) -> str:
    """Measures of pairs, given as a SELECT over the steps so far."""
    s.add("found", select)
    return _ratios(s, "(SELECT count(*) FROM found)", "(SELECT count(*) FROM found f JOIN gold g ON f.left_id = g.left_id AND f.right_id = g.right_id)")


def between(s: Steps, before: str) -> str:
    """Measures of one stage: the members `before` and the current ones."""
    s.add("old", f"SELECT block_id, {s.card()} AS cardinality FROM {before} GROUP BY block_id").add("new", f"SELECT block_id, {s.card()} AS cardinality FROM {s.m} GROUP BY block_id")
    s.add("tot", f"SELECT (SELECT CAST(sum(cardinality) AS BIGINT) FROM new) AS after, (SELECT CAST(sum(cardinality) AS BIGINT) FROM old) AS before, {_detected(s, before)} AS had, {_detected(s, s.m)} AS has")
    return s.sql("SELECT *, round(rr * pc, 6) AS alpha FROM (SELECT *, round(1 - after::DOUBLE / before, 6) AS rr, round(has::DOUBLE / had, 6) AS pc FROM tot)")


def point(s: Steps, **names) -> str:
    """(names..., comparisons, detected) of the current members."""
    s.stats()
    return s.sql(f"SELECT {''.join(f'{v} AS {k}, ' for k, v in names.items())}{_total(s)} AS comparisons, {_detected(s, s.m)} AS detected")


def size_curve(s: Steps, extract, top: int) -> str:
    """(size_max, comparisons, detected) of blocks of at most size_max entities, for keys that extract makes of tokens; one collection."""
    s.add("toks", f"SELECT DISTINCT side, eid, tok FROM (SELECT side, eid, unnest({tokens('value')}) AS tok FROM v)").add("parts", f"SELECT DISTINCT eid, key FROM (SELECT eid, unnest({extract('tok')}) AS key FROM toks)")
    s.add("sizes", "SELECT key, count(*) AS n FROM parts GROUP BY key HAVING count(*) > 1")
    s.add("need", "SELECT left_id, right_id, min(n) AS n FROM gold JOIN parts a ON a.eid = left_id JOIN parts b ON b.eid = right_id AND a.key = b.key JOIN sizes ON sizes.key = a.key GROUP BY left_id, right_id")
    return s.sql(f"SELECT x AS size_max, (SELECT CAST(coalesce(sum(n * (n - 1) // 2), 0) AS BIGINT) FROM sizes WHERE n <= x) AS comparisons, (SELECT count(*) FROM need WHERE n <= x) AS detected FROM (SELECT CAST(unnest(range(2, {top + 1})) AS INTEGER) AS x)")


def union(selects: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({x})" for x in selects)


def attribute_similarity(profiles: str, model: str, two_sided: bool = False) -> str:
    s, select = _similarity(profiles, model, two_sided, 6)
    return s.sql(select)


def _similarity(profiles: str, model: str, two_sided: bool, places: int) -> tuple[Steps, str]:
    n, graph, chars = int(model[1]), model.endswith("GG"), model[0] == "C"
    units = "list_filter(string_split(lower(value), ''), lambda c: c <> '')" if chars else f"list_filter(string_split_regex(lower(value), '{SPLIT}'), lambda t: t <> '')"
    grams = f"list_transform(range(1, greatest(len(u) - {n} + 1, 1) + 1), lambda i: array_to_string(u[i:i + {n - 1}], '{'' if chars else ' '}'))"
    edges = f"flatten(list_transform(range(1, len(g) + 1), lambda i: list_transform(g[i + 1:i + {n}], lambda x: g[i] || chr(1) || x)))"
    s = Steps(profiles, two_sided).add("un", f"SELECT side, attr, {units} AS u FROM v").add("gr", f"SELECT side, attr, {grams} AS g FROM un WHERE len(u) > 0")
    if graph:
        s.add("nv", "SELECT side, attr, count(*) AS c FROM gr GROUP BY side, attr")
        s.add("f", f"SELECT side, attr, gram, count(*)::DOUBLE / c AS weight FROM (SELECT side, attr, unnest({edges}) AS gram FROM gr) JOIN nv USING (side, attr) GROUP BY side, attr, gram, c")
    else:
        s.add("f", "SELECT side, attr, gram, count(*)::DOUBLE AS weight FROM (SELECT side, attr, unnest(g) AS gram FROM gr) GROUP BY side, attr, gram")
    s.add("gram_own", "SELECT side, attr, count(*) AS n, sqrt(sum(weight * weight)) AS norm FROM f GROUP BY side, attr")
    sim = "sum(least(a.weight, b.weight) / greatest(a.weight, b.weight)) / greatest(x.n, y.n)" if graph else "count(*)::DOUBLE / (x.n + y.n - count(*))" if chars else "sum(a.weight * b.weight) / (x.norm * y.norm)"
    apart = "a.side <> b.side" if two_sided else "a.attr <> b.attr"
    return s, (f"""SELECT CAST(a.side AS INTEGER) AS side1, a.attr AS attr1, CAST(b.side AS INTEGER) AS side2, b.attr AS attr2, round({sim}, {places}) AS sim FROM f a JOIN f b ON a.gram = b.gram AND {apart}
        JOIN gram_own x ON x.side = a.side AND x.attr = a.attr JOIN gram_own y ON y.side = b.side AND y.attr = b.attr GROUP BY a.side, a.attr, b.side, b.attr, x.n, y.n, x.norm, y.norm""")


def attribute_blocks(profiles: str, model: str, two_sided: bool = False) -> Steps:
    """Token blocks within clusters of names: each name with its most similar one, closed; the rest together."""
    s, select = _similarity(profiles, model, two_sided, 9)
    s.add("sims", select).add("best", "SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY side1, attr1 ORDER BY sim DESC, attr2, side2) AS r FROM sims) WHERE r = 1")
    s.add("names", "SELECT side, attr, dense_rank() OVER (ORDER BY attr, side) AS id FROM (SELECT DISTINCT side, attr FROM v)")
    s.add("link", "SELECT x.id AS a, y.id AS b FROM best JOIN names x ON x.side = side1 AND x.attr = attr1 JOIN names y ON y.side = side2 AND y.attr = attr2")
    s.add("both_ways", "SELECT a, b FROM link UNION SELECT b, a FROM link").add("reach", "SELECT a, b FROM both_ways UNION SELECT reach.a, both_ways.b FROM reach JOIN both_ways ON reach.b = both_ways.a")
    s.add("comp", "SELECT a AS id, least(a, min(b)) AS least_id FROM reach GROUP BY a")
    s.add("clusters", "SELECT n.side, n.attr, coalesce(l.attr || '#' || l.side, '~') AS cluster FROM names n LEFT JOIN comp ON comp.id = n.id LEFT JOIN names l ON l.id = comp.least_id")
    s.add("keys", f"SELECT DISTINCT side, eid, cluster || '|' || tok AS key FROM (SELECT side, eid, attr, unnest({tokens('value')}) AS tok FROM v) JOIN clusters USING (side, attr)")
    return s.blocks()


def canopies(profiles: str, q: int, w1: str, w2: str, seed: int = 42) -> str:
    """Canopies of two collections: members of side 1 leave at the earliest close seed of side 0."""
    s = Steps(profiles, True).keys(lambda t: qgrams(t, q)).add("n_keys", "SELECT side, eid, count(*) AS n FROM keys GROUP BY side, eid")
    s.add("near", f"""SELECT a.eid AS s, b.eid AS e, round(count(*)::DOUBLE / (x.n + y.n - count(*)), 9) AS sim, md5('{seed}:' || a.eid) || printf('%020d', a.eid) AS sp FROM keys a JOIN keys b ON a.key = b.key AND a.side = 0 AND b.side = 1
        JOIN n_keys x ON x.side = 0 AND x.eid = a.eid JOIN n_keys y ON y.side = 1 AND y.eid = b.eid GROUP BY a.eid, b.eid, x.n, y.n HAVING round(count(*)::DOUBLE / (x.n + y.n - count(*)), 9) > {w1}""")
    s.add("leaves", f"SELECT e, min(sp) AS until FROM near WHERE sim > {w2} GROUP BY e").add("held", "SELECT s, near.e FROM near LEFT JOIN leaves ON near.e = leaves.e WHERE until IS NULL OR until >= sp")
    return s.sql("SELECT CAST(s AS VARCHAR) AS block_id, 1 AS side, e AS eid FROM held UNION ALL SELECT DISTINCT CAST(s AS VARCHAR), 0, s FROM held")


def combinations(q: int, threshold: str):
    """Keys of a token as an extractor for Steps.keys: choices of its q-grams by bit mask."""

    def extract(token: str) -> str:
        grams = f"({qgrams(token, q)})[1:15]"
        least = f"greatest(CAST(floor(len({grams}) * CAST({threshold} AS DECIMAL(6,4))) AS INTEGER), 1)"
        return (f"list_distinct(list_transform(list_filter(range(1, CAST(1 AS BIGINT) << len({grams})), lambda k: bit_count(k) >= {least}), "
                f"lambda k: array_to_string(list_filter({grams}, lambda g, i: (k >> CAST(i - 1 AS INTEGER)) & 1 = 1), '')))")

    return extract
