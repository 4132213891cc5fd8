"""The engine's definitions once more, as SQL text: an independent path for checking results."""

from __future__ import annotations

from itertools import combinations

from cubefind.functions.stats import logistic_tail_sql, normal_cdf_sql
from cubefind.model import Dim, Measure
from cubefind.operators.cube import bit
from cubefind.operators.significance import BETA, FLAT, TYPES
from cubefind.operators.steps import STEPS
from cubefind.plans.chains import Chain, enumerate_chains
from cubefind.workloads import Input

SPAN = "coalesce({c}, 0) AS {c}"


class Sql:
    def __init__(self, given: Input):
        self.given = given
        self.d = len(given.dims)
        self.codes = [f"c{i + 1}" for i in range(self.d)]
        self.dims = [Dim(n, None, o) for n, _, o in given.dims]
        self.parts: list[str] = []

    def list(self, *more: str) -> str:
        return ", ".join([*self.codes, *more])

    def others(self, x: int) -> str:
        return ", ".join(["gid", *(c for i, c in enumerate(self.codes) if i != x)])

    def add(self, name: str, body: str, keep: bool = False) -> None:
        """keep: the part is read more than once, so it is computed once."""
        self.parts.append(f"{name} AS {'MATERIALIZED ' if keep else ''}({body})")

    def cells(self, most: int | None = None) -> Sql:
        """cells: gid, codes, m (decimal), v. most: only those with so many fixed dimensions, which is all that heavy peer sets
        need if no cell of `most` dimensions is heavy."""
        self.add("facts", self.given.facts_sql(), keep=True)
        ranks = ", ".join(f"CAST(dense_rank() OVER (ORDER BY {n} NULLS FIRST) AS INT) AS c{i + 1}, {n}" for i, (n, _, _) in enumerate(self.given.dims))
        self.add("coded", f"SELECT {ranks}, x FROM facts", keep=True)
        masks = f"{2**self.d - 1} - grouping({', '.join(self.codes)})"
        groups = f"CUBE ({', '.join(self.codes)})"
        if most is not None:
            groups = "GROUPING SETS (" + ", ".join(f"({', '.join(g)})" for n in range(most + 1) for g in combinations(self.codes, n)) + ")"
        zero = ", ".join(SPAN.format(c=c) for c in self.codes)
        self.add("grouped", f"SELECT CAST({masks} AS INT) AS gid, {zero}, sum(x) AS s, count(*) AS n, max(x) AS hi, min(x) AS lo FROM coded GROUP BY {groups}", keep=True)
        v = {"sum": "CAST(s AS DOUBLE)", "count": "CAST(n AS DOUBLE)", "avg": "CAST(s AS DOUBLE) / n", "max": "CAST(hi AS DOUBLE)", "min": "CAST(lo AS DOUBLE)"}[self.given.agg]
        m = "CAST(n AS DECIMAL(38, 2))" if self.given.agg == "count" else "CAST(s AS DECIMAL(38, 2))"
        self.add("cells", f"SELECT gid, {self.list()}, {m} AS m, {v} AS v FROM grouped WHERE n > 0", keep=True)
        return self

    def derived(self, chains: list[Chain]) -> Sql:
        """derived: gid, codes, m, chain, value. Level by level: all steps along one dimension are columns of one pass."""
        self.chains = chains
        steps = list(dict.fromkeys(s for c in chains for s, _ in c.steps))
        number = {(s, x): 1 + i * self.d + x for i, s in enumerate(steps) for x in range(self.d)}
        base = len(number) + 1
        ends, after = {}, {}
        for i, c in enumerate(chains):
            node = 0
            for k, step in enumerate(c.steps):
                node = node * base + number[step]
                after.setdefault(k, set()).add((step, node))
            ends[node] = i
        self.add("level0", f"SELECT gid, {self.list()}, m, 0::BIGINT AS node, v AS value FROM cells")
        for k in sorted(after):
            parts = []
            for x in range(self.d):
                here = [s for s in steps if any(y == x and s == t for (t, y), _ in after[k])]
                if here:
                    made = ", ".join(f"{STEPS[s].sql('value', self.codes[x], 'node, ' + self.others(x))} AS w_{s}" for s in here)
                    pairs = " UNION ALL ".join(f"SELECT gid, {self.list()}, m, node * {base} + {number[s, x]} AS node, w_{s} AS value FROM made" for s in here)
                    parts.append(f"SELECT * FROM (WITH made AS MATERIALIZED (SELECT gid, {self.list()}, m, node, {made} FROM level{k} WHERE {self.codes[x]} <> 0) {pairs}) AS t{x}")
            valid = ", ".join(str(n) for n in sorted({n for _, n in after[k]}))
            self.add(f"level{k + 1}", f"SELECT * FROM ({' UNION ALL '.join(parts)}) AS u WHERE node IN ({valid})", keep=True)
        numbers = ", ".join(f"({n}::BIGINT, {i})" for n, i in ends.items())
        depths = sorted({len(c.steps) for c in chains})
        rows = " UNION ALL ".join(f"SELECT * FROM level{k}" for k in depths)
        self.add("derived", f"SELECT gid, {self.list()}, m, chain, value FROM ({rows}) AS l JOIN (VALUES {numbers}) AS e(node, chain) ON l.node = e.node")
        return self

    def members(self, axes: list[int] | None = None, source: str = "derived", more: str = "m, chain, value", floor: float = 0.0) -> Sql:
        """floor: only peer sets of that share of the total, enough for findings of that score (a score is at most the share)."""
        out = []
        for a in range(self.d) if axes is None else axes:
            zero = ", ".join(f"0 AS {c}" if i == a else c for i, c in enumerate(self.codes))
            out.append(f"SELECT {a} AS axis, gid - {bit(self.d, a)} AS gid, {zero}, {self.codes[a]} AS member, {more} FROM {source} WHERE {self.codes[a]} <> 0")
        body = " UNION ALL ".join(out)
        if floor:
            heavy = f"SELECT gid, {self.list()} FROM cells WHERE CAST(m AS DOUBLE) >= {floor} * (SELECT CAST(m AS DOUBLE) FROM cells WHERE gid = 0)"
            body = f"SELECT * FROM ({body}) AS a SEMI JOIN ({heavy}) AS h USING (gid, {self.list()})"
        self.add("members", body)
        return self

    def findings(self, types: tuple[str, ...] = TYPES, beta: float = BETA) -> Sql:
        key = f"axis, gid, {self.list()}, chain"
        self.add("ranked", f"SELECT *, row_number() OVER (PARTITION BY {key} ORDER BY value DESC NULLS LAST, member) AS r, count(value) OVER (PARTITION BY {key}) AS n FROM members")
        live, x, t = "value IS NOT NULL", "value", "CAST(member AS DOUBLE)"
        add = lambda cond, e, name: f"sum(CASE WHEN {cond} THEN {e} ELSE 0.0::DOUBLE END) AS {name}"
        down, up = f"pow(r::DOUBLE, -{beta})", f"pow((n - r + 1)::DOUBLE, -{beta})"
        cols = [
            "sum(m) AS m", "max(n) AS n", f"max(CASE WHEN {live} AND r = 1 THEN {x} END) AS top", f"max(CASE WHEN {live} AND r = n THEN {x} END) AS low",
            f"max(CASE WHEN {live} AND r = 1 THEN member END) AS top_at", f"max(CASE WHEN {live} AND r = n THEN member END) AS low_at",
            add(live, x, "sx"), add(live, f"{x} * {x}", "sxx"), add(live, t, "st"), add(live, f"{t} * {t}", "stt"), add(live, f"{t} * {x}", "stx"),
            add(f"{live} AND r > 1", f"{x} * {down}", "fxz"), add(f"{live} AND r > 1", f"{down} * {down}", "fzz"), add(f"{live} AND r > 1", down, "fz"),
            add(f"{live} AND r < n", f"-{x} * {up}", "lxz"), add(f"{live} AND r < n", f"{up} * {up}", "lzz"), add(f"{live} AND r < n", up, "lz"),
        ]
        self.add("sums", f"SELECT {key}, {', '.join(cols)} FROM ranked GROUP BY {key}", keep=True)
        out = []
        for kind in types:
            if kind == "trend":
                ordinal = ", ".join(str(i) for i, d in enumerate(self.dims) if d.ordinal) or "-1"
                self.add("lines", f"SELECT {key}, m, stt - st * st / n AS tt, stx - st * sx / n AS tx, sxx - sx * sx / n AS xx, sxx FROM sums WHERE n >= 3 AND axis IN ({ordinal})")
                self.add("slopes", f"SELECT {key}, m, CASE WHEN xx > {FLAT} * sxx THEN tx / tt ELSE 0 END AS slope, CASE WHEN xx > {FLAT} * sxx THEN least(tx * tx / (tt * xx), 1.0) ELSE 0 END AS fit FROM lines")
                out.append(f"SELECT {key}, m, 'trend' AS type, CASE WHEN slope < 0 THEN 'falling' ELSE 'rising' END AS direction, 0 AS subject, fit * (1 - {logistic_tail_sql('abs(slope)')}) AS significance FROM slopes")
            else:
                first = kind == "first"
                p = "f" if first else "l"
                top, at, sign = ("top", "top_at", "") if first else ("-low", "low_at", "-")
                self.add(f"{kind}_a", f"SELECT {key}, m, {at} AS subject, {top} AS top, ({sign}sx) - ({top}) AS sx, sxx - ({top}) * ({top}) AS sxx, {p}xz AS xz, {p}zz AS zz, {p}z AS z, CAST(n - 1 AS DOUBLE) AS k, {p}xz / {p}zz AS a FROM sums WHERE n >= 4")
                self.add(f"{kind}_b", f"SELECT *, (sx - a * z) / k AS mean, sxx - 2 * a * xz + a * a * zz AS squares FROM {kind}_a")
                self.add(f"{kind}_c", f"SELECT *, (squares - k * mean * mean) / (k - 1) AS variance, top - a - mean AS gap FROM {kind}_b")
                cdf = normal_cdf_sql("(gap / sqrt(greatest(variance, 1e-300)))")
                out.append(f"SELECT {key}, m, '{kind}' AS type, '{'high' if first else 'low'}' AS direction, subject, CASE WHEN variance <= {FLAT} * sxx / k THEN CASE WHEN gap > {FLAT} * abs(top) THEN 1.0 ELSE 0.0 END ELSE {cdf} END AS significance FROM {kind}_c")
        self.add("found", " UNION ALL ".join(out))
        self.add("scored", f"SELECT {key}, m, type, direction, subject, CAST(m AS DOUBLE) / (SELECT CAST(m AS DOUBLE) FROM cells WHERE gid = 0) AS weight, significance FROM found")
        self.add("findings", "SELECT *, weight * significance AS score FROM scored")
        return self

    def names(self) -> str:
        """Expressions that turn codes into names: joins with the coded facts' values."""
        for i, (n, _, _) in enumerate(self.given.dims):
            self.add(f"names{i}", f"SELECT DISTINCT c{i + 1} AS code, coalesce(CAST({n} AS VARCHAR), 'null') AS name FROM coded")
        cell = ", ".join(f"CASE WHEN c{i + 1} <> 0 THEN '{n}=' || (SELECT name FROM names{i} WHERE code = c{i + 1}) END" for i, (n, _, _) in enumerate(self.given.dims))
        axis = "CASE axis " + " ".join(f"WHEN {i} THEN '{n}'" for i, (n, _, _) in enumerate(self.given.dims)) + " END"
        subject = "CASE WHEN subject = 0 THEN NULL " + " ".join(f"WHEN axis = {i} THEN (SELECT name FROM names{i} WHERE code = subject)" for i in range(self.d)) + " END"
        chain = "CASE chain " + " ".join(f"WHEN {i} THEN '{c.name(self.dims)}'" for i, c in enumerate(self.chains)) + " END"
        return f"concat_ws(',', {cell}) AS cell, {axis} AS axis, {chain} AS chain, type, direction, {subject} AS subject"

    def top(self, k: int, where: str = "true") -> str:
        names = self.names()
        order = f"round(score, 9) DESC, axis, gid, {self.list()}, chain, type"
        self.add("best", f"SELECT *, row_number() OVER (ORDER BY {order}) AS place FROM findings WHERE significance > 0 AND ({where}) ORDER BY {order} LIMIT {k}")
        return self.sql(f"SELECT CAST(place AS INT) AS place, round(score, 6) AS score, round(weight, 6) AS weight, round(significance, 6) AS significance, {names} FROM best")

    def sql(self, final: str) -> str:
        return "WITH " + ",\n".join(self.parts) + "\n" + final


def all_chains(given: Input, tau: int, **kw) -> list[Chain]:
    return enumerate_chains([Dim(n, None, o) for n, _, o in given.dims], Measure("1", given.agg), tau, **kw)


def top_sql(given: Input, k: int, tau: int = 2, types: tuple[str, ...] = TYPES, where: str = "true", floor: float = 0.0, most: int | None = None, **kw) -> str:
    return Sql(given).cells(most).derived(all_chains(given, tau, **kw)).members(floor=floor).findings(types).top(k, where)


def sweep_sql(name: str, points: list[tuple[float, tuple[str, ...], str]]) -> str:
    """One row per point and method: experiment, method, value, findings, best and k-th score. points: (value, methods, SQL of
    the findings)."""
    parts = []
    for value, methods, sql in points:
        names = ", ".join(f"('{m}')" for m in methods)
        parts.append(f"SELECT '{name}' AS experiment, method, CAST({value} AS DOUBLE) AS value, findings, best, last FROM (SELECT count(*) AS findings, max(score) AS best, min(score) AS last FROM ({sql}) AS t) AS a CROSS JOIN (VALUES {names}) AS m(method)")
    return " UNION ALL ".join(parts)
