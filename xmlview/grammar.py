"""View grammars: a DTD in normal form whose productions carry data rules.

Rule functions are Copy (expressions over the parent's members) and Query (SQL in which :member stands for a member of the parent). A query
runs for a whole frontier of parents at once, as a lateral join that Catalyst decorrelates; it is never run node by node, but in the
baseline that does just that.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .dtd import Alt, Dtd, Empty, Seq, Star, Text, is_normal

PARAMETER = re.compile(r":([A-Za-z_]\w*)")


@dataclass(frozen=True)
class Copy:
    """Child members as SQL expressions over :member of the parent."""

    members: dict[str, str]


@dataclass(frozen=True)
class Query:
    """SQL with :member of the parent; its columns are the child's members. distinct: its rows can't repeat for one parent. fanout: rows for a parent, roughly."""

    sql: str
    distinct: bool = False
    fanout: float = 1.0

    @property
    def parameters(self) -> set[str]:
        return set(PARAMETER.findall(self.sql))


@dataclass(frozen=True)
class TextRule:
    member: str


@dataclass(frozen=True)
class EmptyRule:
    pass


@dataclass(frozen=True)
class SeqRule:
    children: dict[str, Copy | Query]


@dataclass(frozen=True)
class AltRule:
    """selector: an expression or query that gives 1..n; branches: (child, function) in the choice's order."""

    selector: str | Query
    branches: tuple[tuple[str, Copy | Query], ...]


@dataclass(frozen=True)
class StarRule:
    child: str
    query: Query
    order_by: str
    """An expression over the child's members, an integer, date, timestamp or text; it orders siblings."""
    unique: bool = False
    """Whether order_by tells siblings apart, as a key does. If not, those that tie are told apart, and ordered, by all their members."""


@dataclass
class ViewGrammar:
    dtd: Dtd
    attributes: dict[str, tuple[str, ...]]
    rules: dict[str, object]
    keys: dict[str, tuple[str, ...]] = field(default_factory=dict)
    """Keys of relations, where declared: a lookup by a whole key gives one tuple at most, and needs no count."""
    key_types: dict[str, str] = field(default_factory=dict)
    """Types of the expressions that order siblings, as they are found."""
    total: frozenset[str] = frozenset()
    """Relations in which every key that is looked up occurs, by declared references: with the key, no check is left."""

    def needed(self) -> dict[str, set[str]]:
        """The members of each symbol that rules at or below it refer to: what has to be stored of its tuples."""
        need: dict[str, set[str]] = {s: set() for s in self.dtd.productions}
        while True:
            before = {s: len(v) for s, v in need.items()}
            for s, r in self.rules.items():
                if isinstance(r, TextRule):
                    need[s].add(r.member)
                if isinstance(r, AltRule):
                    need[s] |= r.selector.parameters if isinstance(r.selector, Query) else set(PARAMETER.findall(r.selector))
                for _, child, f in self.edges(s):
                    used = [f.sql] if isinstance(f, Query) else [x for m, x in f.members.items() if m in need[child]]
                    need[s] |= {p for x in used for p in PARAMETER.findall(x)}
            if before == {s: len(v) for s, v in need.items()}:
                return need

    def one_row(self, f: Query) -> tuple[bool, bool]:
        """Whether declared keys and references prove that a query gives one row at most, and one at least."""
        from .static import conjuncts

        found = conjuncts(f.sql)
        if not found or len(found) != 1 or len(found[0].relations) != 1:
            return False, False
        relation = found[0].relations[0]
        key = self.keys.get(relation)
        most = bool(key) and {k.lower() for k in key} <= set(found[0].bound)
        return most, most and relation in self.total and len(found[0].equal) == len(key) and not found[0].unequal

    def edges(self, symbol: str) -> list[tuple[int, str, object]]:
        """(slot, child, function) of a production's children, in the DTD's order."""
        e, r = self.dtd.productions[symbol], self.rules[symbol]
        if isinstance(e, Seq):
            return [(i + 1, p.name, r.children[p.name]) for i, p in enumerate(e.parts)]
        if isinstance(e, Alt):
            return [(i + 1, c, f) for i, (c, f) in enumerate(r.branches)]
        if isinstance(e, Star):
            return [(1, r.child, r.query)]
        return []


class AbortError(RuntimeError):
    """A rule that owes exactly one tuple gave none or several, or a selector chose no branch."""


def problems(vg: ViewGrammar, spark: SparkSession | None = None, types: dict[str, dict[str, str]] | None = None) -> list[str]:
    """What makes the grammar ill-formed. With a session in which the relations are views, Catalyst analyses the queries too; no job runs."""
    out = []
    kinds = {Text: TextRule, Empty: EmptyRule, Seq: SeqRule, Alt: AltRule, Star: StarRule}
    if vg.attributes.get(vg.dtd.root, ()) != ():
        out.append("the root's attribute must be empty")
    for s, e in vg.dtd.productions.items():
        if not is_normal(e):
            out.append(f"{s}: production isn't in normal form")
            continue
        r = vg.rules.get(s)
        if r is None:
            out.append(f"{s}: no rule")
            continue
        if not isinstance(r, kinds[type(e)]):
            out.append(f"{s}: a {type(e).__name__} production needs a {kinds[type(e)].__name__}")
            continue
        own = set(vg.attributes.get(s, ()))
        if isinstance(r, TextRule):
            if r.member not in own:
                out.append(f"{s}: no member {r.member}")
            continue
        if isinstance(e, Seq) and [p.name for p in e.parts] != list(r.children) and set(r.children) != {p.name for p in e.parts}:
            out.append(f"{s}: rules for {sorted(r.children)} but children {[p.name for p in e.parts]}")
            continue
        if isinstance(e, Alt) and [p.name for p in e.parts] != [c for c, _ in r.branches]:
            out.append(f"{s}: branches don't match the choice")
            continue
        if isinstance(e, Star) and e.part.name != r.child:
            out.append(f"{s}: star of {e.part.name} but a rule for {r.child}")
            continue
        functions = vg.edges(s) + ([(0, "", r.selector)] if isinstance(r, AltRule) and isinstance(r.selector, Query) else [])
        for _, child, f in functions:
            used = f.parameters if isinstance(f, Query) else {p for x in f.members.values() for p in PARAMETER.findall(x)}
            if used - own:
                out.append(f"{s} -> {child}: unknown parameter {sorted(used - own)}")
            if isinstance(f, Copy) and child and set(f.members) != set(vg.attributes.get(child, ())):
                out.append(f"{s} -> {child}: members {sorted(f.members)} but attribute {sorted(vg.attributes.get(child, ()))}")
            if isinstance(f, Query) and spark is not None and not used - own:
                try:
                    got = spark.sql(PARAMETER.sub(lambda m: f"CAST(NULL AS {(types or {}).get(s, {}).get(m[1], 'STRING')})", f.sql)).columns
                except Exception as x:  # noqa: BLE001 - the analyser's message is the problem
                    out.append(f"{s} -> {child}: {str(x).splitlines()[0]}")
                    continue
                if child and set(got) != set(vg.attributes.get(child, ())):
                    out.append(f"{s} -> {child}: columns {sorted(got)} but attribute {sorted(vg.attributes.get(child, ()))}")
    return out


# Frontiers: all nodes of one template node, as (pid, path, m_<member>...): the id of a stored ancestor and the steps from there.
FIXED = ["pid", "path"]
STEP = "struct<slot:int,ord:bigint,rest:string>"


def steps(slots: list[int]):
    """A path of single children."""
    one = ", ".join(f"named_struct('slot', {s}, 'ord', 0L, 'rest', CAST(NULL AS STRING))" for s in slots)
    return F.expr(f"CAST(array({one}) AS array<{STEP}>)")


def root_frontier(spark: SparkSession) -> DataFrame:
    return spark.range(1).select(F.lit(0).cast("bigint").alias("pid"), steps([]).alias("path"))


def bind(expression: str) -> str:
    return PARAMETER.sub(lambda m: f"m_{m[1]}", expression)


def _star_key(vg: ViewGrammar, symbol: str, frame: DataFrame, members: tuple[str, ...]) -> str:
    """The step of a star's child as SQL over m_ columns: siblings in the order of the rule, and never two the same, as a star ranges over a set."""
    rule, key = vg.rules[symbol], bind(vg.rules[symbol].order_by)
    kind = vg.key_types.get(symbol)
    if kind is None:
        kind = vg.key_types[symbol] = frame.selectExpr(f"{key} AS k").schema["k"].dataType.simpleString()
    if kind in ("tinyint", "smallint", "int", "bigint"):
        ord_, rest = f"CAST({key} AS BIGINT)", "CAST(NULL AS STRING)"
    elif kind in ("date", "timestamp"):
        ord_, rest = f"unix_micros(CAST({key} AS TIMESTAMP))", "CAST(NULL AS STRING)"
    elif kind == "string":
        ord_, rest = "0L", f"coalesce({key}, '')"
    else:
        raise TypeError(f"siblings can't be ordered by a {kind}: {rule.order_by}")
    if not rule.unique:
        whole = ", ".join(f"'{m}', m_{m}" for m in members)
        rest = f"concat(coalesce({rest}, ''), '\x01', to_json(named_struct({whole}), map('ignoreNullFields', 'false')))"
    return f"named_struct('slot', 1, 'ord', coalesce({ord_}, {-(1 << 63) + 1}L), 'rest', {rest})"


def step(frontier: DataFrame, vg: ViewGrammar, symbol: str, slot: int, child: str, f, checks: bool = True, needed: set[str] | None = None) -> DataFrame:
    """The frontier of a child: one plan for all parents, whatever their number. needed: the members that it keeps, by default all."""
    rule = vg.rules[symbol]
    star, choice = isinstance(rule, StarRule), isinstance(rule, AltRule)
    spark = frontier.sparkSession

    def bound(sql: str) -> str:
        return PARAMETER.sub(lambda m: f"f.m_{m[1]}", sql)

    def counted(column: str, query: Query, good: str, message: str) -> str:
        """An expression that fails unless the query gave one row; what the declared keys prove isn't checked."""
        most, least = vg.one_row(query)
        if not checks or (most and least):
            return column
        one = good if most else f"{good} AND count(*) OVER (PARTITION BY pid, path) = 1"
        return f"IF({one}, {column}, raise_error('{message}'))"

    if choice:
        if isinstance(rule.selector, Query):
            frontier = spark.sql(f"SELECT f.*, s.* FROM {{f}} f LEFT JOIN LATERAL ({bound(rule.selector.sql)}) s(pick) ON true", f=frontier)
            pick = counted("pick", rule.selector, "true", f"selector of {symbol} gave several rows")
        else:
            pick = bind(rule.selector)
        if checks:
            frontier = frontier.withColumn("pick", F.expr(pick))
            pick = f"IF(pick BETWEEN 1 AND {len(rule.branches)}, CAST(pick AS INT), raise_error('selector of {symbol} chose no branch'))"
        frontier = frontier.where(f"{pick} = {slot}").drop("pick")
    members = vg.attributes.get(child, ())
    kept = [m for m in members if needed is None or m in needed]
    below = f"named_struct('slot', {slot}, 'ord', 0L, 'rest', CAST(NULL AS STRING))"
    if isinstance(f, Copy):
        return frontier.selectExpr("pid", f"concat(path, array({below})) AS path", *(f"{bind(f.members[m])} AS m_{m}" for m in kept))
    columns = "".join(f", b.{m} AS m_{m}" for m in members)
    if star:
        out = spark.sql(f"SELECT f.pid, f.path{columns} FROM {{f}} f JOIN LATERAL ({bound(f.sql)}) b ON true", f=frontier)
        if not f.distinct:
            out = out.dropDuplicates(["pid", "path", *(f"m_{m}" for m in members)])
        below = _star_key(vg, symbol, out, members)
    else:
        out = spark.sql(f"SELECT f.pid, f.path{columns}, b.found_ AS found_ FROM {{f}} f LEFT JOIN LATERAL (SELECT q.*, 1 AS found_ FROM ({bound(f.sql)}) q) b ON true", f=frontier)
        if checks:
            out = out.withColumn("found_", F.expr(counted("found_", f, "found_ = 1", f"rule {symbol} -> {child} owes one tuple"))).where("found_ = 1")
    return out.selectExpr("pid", f"concat(path, array({below})) AS path", *(f"m_{m}" for m in kept))


def collapse_entities(nodes: DataFrame) -> DataFrame:
    """Nodes without entities: paths keep their order, and depths count types only, so that nothing else changes."""
    return nodes.where("kind <> 'entity'")
