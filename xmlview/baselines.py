"""The baselines: node at a time, everything in one query, SQL's own recursion, fixed templates, and SQL with XML constructors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .conform import conformance_violations
from .dtd import Dtd, recursive_types
from .evaluate import EvalOptions, Result, evaluate
from .functions import element, escape
from .grammar import PARAMETER, AbortError, AltRule, Copy, StarRule, TextRule, ViewGrammar


def naive_publish(vg: ViewGrammar, spark: SparkSession, max_nodes: int = 10_000) -> list[tuple[tuple, str, str | None]]:
    """The conceptual semantics, node by node: (path, tag, text) in document order, entities left out. One query for each node: for tiny instances."""
    out: list[tuple[tuple, str, str | None]] = []

    def rows(f, parent: dict) -> list[dict]:
        if isinstance(f, Copy):
            if not f.members:
                return [{}]
            sql = "SELECT " + ", ".join(f"{e} AS {m}" for m, e in f.members.items())
        else:
            sql = f.sql
        used = set(PARAMETER.findall(sql))
        return [r.asDict() for r in spark.sql(sql, args={p: parent[p] for p in used}).collect()]

    def one(f, parent: dict, what: str) -> dict:
        found = rows(f, parent)
        if len(found) != 1:
            raise AbortError(f"{what} owes one tuple and gave {len(found)}")
        return found[0]

    def expand(symbol: str, value: dict, path: tuple) -> None:
        if len(out) > max_nodes:
            raise RuntimeError("too many nodes")
        rule = vg.rules[symbol]
        if symbol not in vg.dtd.entities:
            out.append((path, symbol, None if not isinstance(rule, TextRule) or value[rule.member] is None else str(value[rule.member])))
        if isinstance(rule, StarRule):
            members = vg.attributes[rule.child]
            distinct = {tuple(r[m] for m in members): {m: r[m] for m in members} for r in rows(rule.query, value)}
            keyed = [(spark.sql("SELECT " + rule.order_by, args={p: v[p] for p in set(PARAMETER.findall(rule.order_by))}).head()[0], v) for v in distinct.values()]
            for key, v in keyed:
                expand(rule.child, v, (*path, (1, key, "" if rule.unique else str(v))))
            return
        edges = vg.edges(symbol)
        if isinstance(rule, AltRule):
            pick = one(rule.selector, value, f"selector of {symbol}") if not isinstance(rule.selector, str) else one(Copy({"pick": rule.selector}), value, symbol)
            chosen = next(iter(pick.values()))
            if chosen is None or not 1 <= chosen <= len(edges):
                raise AbortError(f"selector of {symbol} chose no branch")
            edges = [edges[chosen - 1]]
        for slot, child, f in edges:
            v = one(f, value, f"rule {symbol} -> {child}")
            expand(child, v, (*path, (slot, 0, "")))

    expand(vg.dtd.root, {}, ())
    return sorted(out)


def without_anchors(vg: ViewGrammar, spark: SparkSession, **options) -> Result:
    """The same evaluation, but nothing is stored within a round."""
    return evaluate(vg, spark, EvalOptions(anchors="none", **options))


def static_publish(vg: ViewGrammar, spark: SparkSession) -> Result:
    """A view without recursion, unfolded once, cut into fragments without stored results."""
    if recursive_types(vg.dtd):
        raise ValueError("a static view tree can't be recursive")
    return evaluate(vg, spark, EvalOptions(anchors="none", depth=1_000))


def one_outer_union(vg: ViewGrammar, spark: SparkSession, **options) -> Result:
    return evaluate(vg, spark, EvalOptions(fragmenting="single", anchors="none", **options))


def query_per_node(vg: ViewGrammar, spark: SparkSession, **options) -> Result:
    return evaluate(vg, spark, EvalOptions(fragmenting="singletons", anchors="none", **options))


def recursive_sql(spark: SparkSession, brand: str, levels: int = 100) -> DataFrame:
    """(depth, path, partkey): the part tree by SQL's linear recursion. It has no mutual recursion; LIMIT ALL lifts the engine's limit of a million rows."""
    return spark.sql(
        f"""WITH RECURSIVE tree(partkey, path, depth) MAX RECURSION LEVEL {levels} AS (
              SELECT p_partkey, lpad(CAST(p_partkey AS STRING), 10, '0'), 0 FROM part WHERE p_brand = '{brand}'
              UNION ALL SELECT m.child, concat(t.path, '/', lpad(CAST(m.child AS STRING), 10, '0')), t.depth + 1 FROM tree t JOIN made_of m ON m.parent = t.partkey)
            SELECT depth, path, partkey FROM tree LIMIT ALL"""
    )


def typecheck_after(nodes: DataFrame, dtd: Dtd) -> DataFrame:
    """Publish freely, check afterwards."""
    return conformance_violations(nodes, dtd)


def template_publish(df: DataFrame, row_tag: str) -> DataFrame:
    """Each row by a fixed template: an element with one child for each column."""
    return df.select(F.regexp_replace(F.to_xml(F.struct(*df.columns), {"rowTag": row_tag, "indent": ""}), "\\s+$", "").alias("xml"))


def constructor_publish(orders: DataFrame, items: DataFrame) -> DataFrame:
    """(okey, xml): orders with their items by XML constructors in SQL, nested by an ordered aggregate."""
    inner = items.select("l_orderkey", "l_partkey", F.col("l_quantity").cast("bigint").alias("q")).distinct()
    built = inner.withColumn("x", element("item", element("part_no", F.col("l_partkey").cast("string")), element("qty", F.col("q").cast("string"))))
    nested = built.groupBy("l_orderkey").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("l_partkey", "q", "x"))), lambda s: s["x"]), "").alias("xs"))
    joined = orders.join(nested, orders.o_orderkey == nested.l_orderkey, "left")
    return joined.select(F.col("o_orderkey").alias("okey"), element("order", element("okey", escape(F.col("o_orderkey").cast("string"))), F.coalesce("xs", F.lit(""))).alias("xml"))
