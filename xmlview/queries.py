"""Queries over the view engine, and the SQL that each can be held against."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, evaluate, operators, sources, workloads
from .conform import conformance_violations
from .evaluate import EvalOptions, assign_path_ids, expand_keys, outer_union
from .functions import escape, path_text
from .grammar import collapse_entities
from .plans.choice import greedy
from .plans.costs import Costs, Weights
from .plans.template import unfold
from .tag import nested_xml, pieces

BRAND = workloads.BRAND


def _plain(nodes: DataFrame) -> DataFrame:
    n = collapse_entities(nodes)
    return n.select(F.col("depth").cast("bigint").alias("depth"), path_text(F.col("path")).alias("path"), "tag", "text")


def _tree(spark, d, cyclic=False, full=False, **options) -> DataFrame:
    sources.register(spark, d, full=full, cyclic=cyclic)
    return evaluate.evaluate(workloads.part_hierarchy(), spark, EvalOptions(**options)).nodes


def q_supply_pairs(spark: SparkSession, d: str) -> DataFrame:
    return sources.supply_all(spark, d)


def q_supply_top4(spark, d):
    return sources.supply(spark, d)


def q_made_of_sparse(spark, d):
    return sources.made_of(spark, d)


def q_made_of_full(spark, d):
    return sources.made_of(spark, d, full=True)


def q_root_parts(spark, d):
    return sources.relation(spark, d, "part").where(F.col("p_brand") == BRAND).select(F.col("p_partkey").alias("partkey"), F.col("p_name").alias("name"))


def q_supplier_star(spark, d):
    s = sources.relation(spark, d, "supplier")
    return q_root_parts(spark, d).join(sources.supply(spark, d), "partkey").join(s, F.col("suppkey") == s.s_suppkey).select("partkey", "suppkey", F.col("s_name").alias("sname"), F.col("name").alias("pname"))


def q_address_choice(spark, d):
    s, n = sources.relation(spark, d, "supplier"), sources.relation(spark, d, "nation")
    both = s.join(n, s.s_nationkey == n.n_nationkey).join(sources.supplier_addr(spark, d), F.col("suppkey") == s.s_suppkey)
    return both.select("suppkey", F.when(F.col("n_name") == workloads.DOMESTIC, 1).otherwise(2).cast("bigint").alias("branch"), "addr", F.when(F.col("n_name") != workloads.DOMESTIC, F.col("n_name")).alias("nation"))


def q_narrow_level1(spark, d):
    p = sources.relation(spark, d, "part")
    roots = q_root_parts(spark, d).select(F.col("partkey").alias("parent"))
    return roots.join(sources.made_of(spark, d), "parent").join(p, F.col("child") == p.p_partkey).select("parent", "child", F.col("p_name").alias("name"))


def q_narrow_level2(spark, d):
    p = sources.relation(spark, d, "part")
    up = q_narrow_level1(spark, d).select(F.col("parent").alias("k0"), F.col("child").alias("k1"))
    return up.join(sources.made_of(spark, d), up.k1 == F.col("parent")).join(p, F.col("child") == p.p_partkey).select("k0", "k1", F.col("child").alias("k2"), F.col("p_name").alias("name"))


def q_outer_union_two_branches(spark, d):
    """One wide table: roots with their suppliers, roots with their parts; a childless root stays by the outer join."""
    roots = q_root_parts(spark, d)
    s = q_supplier_star(spark, d).select(F.col("partkey").alias("pk"), "suppkey", "sname")
    m = q_narrow_level1(spark, d).select(F.col("parent").alias("pk"), "child", F.col("name").alias("cname"))
    first = roots.join(s, roots.partkey == s.pk, "left").select("partkey", "name", "suppkey", "sname")
    second = roots.join(m, roots.partkey == m.pk).select("partkey", "child", "cname")
    return outer_union([("supplier", first), ("part", second)], ["partkey"])


def q_key_dictionary_dense(spark, d):
    return assign_path_ids(q_narrow_level1(spark, d), ["parent", "child"])


def _level2_over_ids(spark, d):
    ids = q_key_dictionary_dense(spark, d)
    p = sources.relation(spark, d, "part")
    edges = sources.made_of(spark, d).toDF("up", "down")
    return ids, ids.join(edges, ids.child == edges.up).join(p, F.col("down") == p.p_partkey).select("path_id", F.col("down").alias("k2"), F.col("p_name").alias("name"))


def q_compressed_level2(spark, d):
    return _level2_over_ids(spark, d)[1]


def q_level2_over_anchor(spark, d):
    """The second level over the stored first one: a join less."""
    ids, level2 = _level2_over_ids(spark, d)
    return expand_keys(level2, ids).select(F.col("parent").alias("k0"), F.col("child").alias("k1"), "k2", "name")


def q_inverse_keys(spark, d):
    ids, level2 = _level2_over_ids(spark, d)
    return expand_keys(level2.select("path_id").distinct(), ids).select("path_id", "parent", "child")


def q_part_tree_nodes(spark, d):
    return _plain(_tree(spark, d))


def q_part_tree_unfold1(spark, d):
    return _plain(_tree(spark, d, depth=2, anchors="none", path_ids="sparse"))


def q_part_tree_unfold10(spark, d):
    return _plain(_tree(spark, d, depth=20, fragmenting="single", anchors="all"))


def q_part_tree_adaptive(spark, d):
    return _plain(_tree(spark, d, depth=4, adaptive_depth=True, path_ids="dense"))


def q_part_tree_composite_keys(spark, d):
    return _plain(_tree(spark, d, depth=6, path_ids="off"))


def q_part_tree_no_anchors(spark, d):
    return _plain(_tree(spark, d, depth=6, anchors="none"))


def q_part_tree_single_union(spark, d):
    return _plain(_tree(spark, d, depth=6, fragmenting="single", anchors="none"))


def q_part_tree_singletons(spark, d):
    return _plain(_tree(spark, d, depth=6, fragmenting="singletons", anchors="none"))


def q_part_tree_depth_counts(spark, d):
    n = collapse_entities(_tree(spark, d)).where(F.col("tag") == "part")
    return n.groupBy((F.col("depth") - 2).cast("bigint").alias("level")).agg(F.count("*").alias("n"))


def q_recursive_sql(spark, d):
    sources.register(spark, d)
    return baselines.recursive_sql(spark, BRAND).select(F.col("depth").cast("bigint").alias("depth"), "path", "partkey")


def q_part_xml(spark, d):
    """Each root part's subtree as text, with addresses."""
    sources.register(spark, d)
    return nested_xml(evaluate.publish(workloads.part_hierarchy_addresses(), spark))


def _xml(vg, spark, d):
    sources.register(spark, d)
    return nested_xml(evaluate.publish(vg, spark, EvalOptions(depth=30)))


def q_region_xml(spark, d):
    return _xml(workloads.geography(), spark, d)


def q_order_xml(spark, d):
    return _xml(workloads.ledger(), spark, d)


def q_nation_supply_xml(spark, d):
    return _xml(workloads.nation_supply(), spark, d)


def q_order_constructors(spark, d):
    return baselines.constructor_publish(sources.relation(spark, d, "orders"), sources.relation(spark, d, "lineitem"))


def q_thread_nodes(spark, d):
    sources.register(spark, d)
    return _plain(evaluate.evaluate(workloads.threads(), spark).nodes)


def q_assembly_nodes(spark, d):
    sources.register(spark, d)
    n = collapse_entities(evaluate.evaluate(workloads.assemblies(), spark).nodes)
    return n.where(F.col("tag") == "assembly").groupBy(F.col("depth").cast("bigint").alias("depth")).agg(F.count("*").alias("n"))


def q_conformance_ok(spark, d):
    sources.register(spark, d)
    vg = workloads.part_hierarchy_addresses()
    return conformance_violations(evaluate.publish(vg, spark), vg.dtd)


def q_conformance_broken(spark, d):
    """The same check over a copy from which the supplier names are missing."""
    nodes = collapse_entities(_tree(spark, d)).where(F.col("tag") != "sname")
    return conformance_violations(nodes, workloads.part_hierarchy().dtd)


def q_entity_collapse(spark, d):
    return _tree(spark, d).groupBy("kind").agg(F.count("*").alias("n"))


def _states(spark, d, cyclic):
    sources.register(spark, d, cyclic=cyclic)
    return evaluate.shared_states(workloads.part_hierarchy(), spark)


def q_cycle_states(spark, d):
    states, edges = _states(spark, d, True)
    return evaluate.cyclic_states(states, edges).where("symbol = 'part'").select(F.get_json_object("members", "$.partkey").cast("bigint").alias("partkey"))


def q_terminates(spark, d):
    states, edges = _states(spark, d, False)
    return evaluate.cyclic_states(states, edges).groupBy().agg((F.count("*") == 0).alias("terminates"))


def q_shared_states(spark, d):
    return _states(spark, d, False)[0].groupBy("symbol").agg(F.count("*").alias("n")).where("symbol IN ('part', 'supplier', 'parts')")


def q_abort_candidates(spark, d):
    """Suppliers for which a lookup of a nation by its region owes one tuple and gives another number."""
    s, n = sources.relation(spark, d, "supplier"), sources.relation(spark, d, "nation")
    found = s.join(n.where("n_regionkey = 0"), s.s_nationkey == n.n_nationkey, "left").groupBy("s_suppkey").agg(F.count("n_nationkey").alias("n"))
    return found.where("n <> 1").select("s_suppkey", "n")


def q_event_feed(spark, d):
    sources.register(spark, d)
    n = collapse_entities(evaluate.evaluate(workloads.event_feed(), spark, EvalOptions(depth=30)).nodes)
    return n.where("kind = 'text'").groupBy("tag", "text").agg(F.count("*").alias("n")).where("tag <> 'uid'")


def q_doc_label_xml(spark, d):
    return _xml(workloads.labelled_documents(), spark, d)


def q_vector_components(spark, d):
    sources.register(spark, d)
    n = collapse_entities(evaluate.evaluate(workloads.vectors(), spark, EvalOptions(depth=30)).nodes).where(F.col("tag") == "c")
    return n.select(F.element_at("path", 1)["ord"].alias("vec_id"), F.element_at("path", -1)["ord"].alias("pos"), "text")


def q_item_xml(spark, d):
    return _xml(workloads.items(), spark, d)


def q_escape_text(spark, d):
    return sources.relation(spark, d, "pages").select("page_id", escape(F.col("html")).alias("xml"))


def q_size_report(spark, d):
    """Cells and null cells of the wide table and of the narrow ones."""
    wide = q_outer_union_two_branches(spark, d).drop("branch")
    narrow = [("narrow supplier", q_supplier_star(spark, d)), ("narrow part", q_narrow_level1(spark, d))]

    def report(name, df):
        nulls = sum(F.col(c).isNull().cast("bigint") for c in df.columns)
        return df.agg(F.lit(name).alias("path_table"), (F.count("*") * len(df.columns)).alias("cells"), F.coalesce(F.sum(nulls), F.lit(0)).cast("bigint").alias("nulls"))

    out = report("outer union", wide)
    for name, df in narrow:
        out = out.unionAll(report(name, df))
    return out


def q_plan_choice(spark, d):
    """Fragments and anchors chosen for unfoldings of the measured view, under both published weights."""
    vg, rows = workloads.part_hierarchy(), []
    for depth in (4, 6, 8, 10):
        for w in (Weights(100, 1, 10), Weights(100, 100, 100)):
            tree = unfold(vg, "db", depth)
            costs = Costs.modelled(tree, vg, w)
            fragments, anchors, trace = greedy(costs)
            rows.append((depth, float(w.fetch), len(tree.nodes), len(fragments), len(anchors), float(trace[-1]), float(greedy(costs, "none")[2][-1])))
    return spark.createDataFrame(rows, "depth int, fetch_weight double, nodes int, fragments int, anchors int, cost double, cost_without double")


def q_narrow_suppliers(spark, d):
    """The narrow path table of suppliers: a fragment query of the engine, over the root parts."""
    sources.register(spark, d)
    r = evaluate.evaluate(workloads.part_hierarchy(), spark, EvalOptions(depth=2, fragmenting="singletons", anchors="none", one_job=False, stop_after=1))
    n = r.nodes.where("tag = 'sname' AND depth = 4")
    return n.select(F.col("path")[0]["ord"].alias("partkey"), F.element_at("path", -2)["ord"].alias("suppkey"), F.col("text").alias("sname"))


def q_part_tree_unfold3(spark, d):
    return _plain(_tree(spark, d, depth=6, path_ids="sparse"))


def q_part_tree_catalyst(spark, d):
    """The plan chosen by Catalyst's estimates of every node's query."""
    return _plain(_tree(spark, d, depth=4, statistics="catalyst"))


def q_part_tree_full_depth4(spark, d):
    """The full relation, four levels deep: parts by level."""
    n = collapse_entities(_tree(spark, d, full=True, depth=9, stop_after=1)).where("tag = 'part'")
    return n.groupBy((F.col("depth") - 2).cast("bigint").alias("level")).agg(F.count("*").alias("n"))


def q_part_tree_all_brands(spark, d):
    """Every part as a root: nodes by depth and tag."""
    sources.register(spark, d)
    n = collapse_entities(evaluate.evaluate(workloads.part_hierarchy(None), spark).nodes)
    return n.groupBy(F.col("depth").cast("bigint").alias("depth"), "tag").agg(F.count("*").alias("n"))


def q_star_ties(spark, d):
    """Siblings whose order key ties, and is text: each a node of its own, in the order of key and members."""
    from pyspark.sql import Window

    sources.register(spark, d)
    n = collapse_entities(evaluate.evaluate(workloads.segments(), spark, EvalOptions(depth=30)).nodes).where("tag = 'cname'")
    return n.select(F.col("path")[0]["ord"].alias("nation"), F.row_number().over(Window.partitionBy(F.col("path")[0]).orderBy("path")).cast("bigint").alias("nth"), F.col("text").alias("name"))


def q_conformance_orphans(spark, d):
    """A copy from which the suppliers themselves are missing, but not what they hold."""
    nodes = collapse_entities(_tree(spark, d)).where("tag <> 'supplier'")
    return conformance_violations(nodes, workloads.part_hierarchy().dtd)


def q_document_pieces(spark, d):
    """The tagger's pieces with their sort keys."""
    return pieces(_tree(spark, d)).select(path_text(F.col("key")).alias("key"), "xml")


def q_thread_xml(spark, d):
    return _xml(workloads.threads(), spark, d)


def q_page_xml(spark, d):
    return _xml(workloads.site(), spark, d)


def q_office_xml(spark, d):
    """A rule body with a union."""
    return _xml(workloads.offices(), spark, d)


def q_lookup_xml(spark, d):
    """A rule that owes one tuple, checked by the engine's guard."""
    return _xml(workloads.lookups("SELECT n_name AS val FROM nation WHERE n_nationkey = :nationkey"), spark, d)


def q_republished_xml(spark, d):
    """XML to XML: the regions' document is read back, and published under another DTD."""
    xml = q_region_xml(spark, d)
    read = xml.select(F.from_xml("xml", "rname string, nation array<struct<nname:string>>", {"rowTag": "region"}).alias("r"))
    read.select(F.col("r.rname").alias("region"), F.explode("r.nation.nname").alias("nation")).createOrReplaceTempView("republished")
    n = collapse_entities(evaluate.evaluate(workloads.atlas(), spark, EvalOptions(depth=30)).nodes).where("kind = 'text'")
    return n.select(F.split(F.col("path")[0]["rest"], "\x01")[0].alias("nation"), "tag", "text")


def q_static_publish(spark, d):
    """The baseline of static view trees: the geography unfolded once, nothing stored."""
    sources.register(spark, d)
    n = collapse_entities(baselines.static_publish(workloads.geography(), spark).nodes)
    return n.groupBy("tag").agg(F.count("*").alias("n"))


def q_template_publish(spark, d):
    return baselines.template_publish(sources.relation(spark, d, "nation").select("n_nationkey", "n_name"), "nation")


def q_tree_query(spark, d):
    """A view of nested queries, turned into a grammar."""
    from .static import from_tree_query

    vg = from_tree_query("geo", [("region", "SELECT r_regionkey AS k, r_name AS name FROM region", "k", ("name",), ":k"), ("nation", "SELECT n_nationkey AS k, n_name AS name FROM nation WHERE n_regionkey = :key", "k", ("name",), ":k")])
    sources.register(spark, d)
    n = collapse_entities(evaluate.evaluate(vg, spark, EvalOptions(depth=30)).nodes).where("kind = 'text'")
    return n.select(F.col("path")[0]["ord"].alias("region"), "tag", "text")


def q_shared_counts(spark, d):
    """How many nodes of each symbol the document has, from its shared states."""
    return evaluate.unrolled(*_states(spark, d, False)).where("symbol IN ('part', 'supplier')")


def q_null_share(spark, d):
    """The engine's own path tables of the root level: rows, cells and nulls, as one outer union and as narrow tables."""
    sources.register(spark, d)
    vg, out = workloads.part_hierarchy(), None
    for how in ("single", "singletons"):
        r = evaluate.evaluate(vg, spark, EvalOptions(depth=2, fragmenting=how, anchors="none", one_job=False, stop_after=1))
        for t in r.tables:
            texts = [c for c in t.tuples.columns if c.startswith("t") and c[1:].isdigit()]
            nulls = sum((F.col(c).isNull().cast("bigint") for c in texts), F.lit(0).cast("bigint"))
            one = t.tuples.agg(F.lit(how).alias("layout"), F.count("*").alias("tuples"), (F.count("*") * len(texts)).alias("cells"), F.coalesce(F.sum(nulls), F.lit(0)).alias("nulls"))
            out = one if out is None else out.unionAll(one)
    return out.groupBy("layout").agg(*(F.sum(c).cast("bigint").alias(c) for c in ("tuples", "cells", "nulls")))


def q_key_width(spark, d):
    """Bytes of the keys of the path tuples, with whole keys and with ids."""
    sources.register(spark, d)
    rows = None
    for ids in ("off", "plain"):
        r = evaluate.evaluate(workloads.part_hierarchy(), spark, EvalOptions(depth=8, path_ids=ids, anchors="all", stop_after=1))
        for t in r.tables:
            one = t.tuples.agg(F.lit(ids).alias("path_ids"), F.count("*").alias("tuples"), F.coalesce(F.sum(F.size("path")), F.lit(0)).cast("bigint").alias("steps"))
            rows = one if rows is None else rows.unionAll(one)
    # An id is 8 bytes, a step 12: a slot and a key.
    return rows.groupBy("path_ids").agg(F.sum("tuples").cast("bigint").alias("tuples"), F.sum(F.col("steps") * 12 + F.when(F.col("path_ids") == "off", 0).otherwise(8) * F.col("tuples")).cast("bigint").alias("key_bytes"))


def q_stream_windows(spark, d):
    """Daily fragments of each user from a stream over the events' files, closed by the watermark; what is still open at the end isn't emitted."""
    import uuid

    from . import streaming
    from .lineage import shared_folder

    name = f"windows_{uuid.uuid4().hex}"
    where = f"{shared_folder(spark)}/{name}"
    # A stream reads a folder: the table's rows, through a copy in the shared folder, all of whose files make one batch, so that none is late.
    sources.relation(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props").write.parquet(f"{where}/in")
    found = streaming.window_fragments(streaming.event_stream(spark, f"{where}/in", 1 << 30), "tumbling", "1 day", late="0 seconds")
    q = found.writeStream.format("parquet").option("path", f"{where}/out").option("checkpointLocation", f"{where}/state").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(found.schema).parquet(f"{where}/out").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "user_id", "n", F.length("xml").cast("bigint").alias("length"))


_D = {k: v for k, v in globals().items() if k.startswith("q_")}
QUERIES = _D | operators.QUERIES

_P = "lpad(CAST({} AS VARCHAR), 10, '0')"
_SUPPLY_ALL = "SELECT l_partkey AS partkey, l_suppkey AS suppkey, CAST(sum(l_quantity) AS BIGINT) AS availqty FROM lineitem GROUP BY 1, 2"
_SUPPLY = f"SELECT partkey, suppkey, availqty FROM ({_SUPPLY_ALL}) QUALIFY row_number() OVER (PARTITION BY partkey ORDER BY availqty DESC, suppkey) <= 4"


def _made(full: bool) -> str:
    keep = "" if full else " AND (31 * p_partkey + 17 * k) % 10 < 4"
    return f"SELECT DISTINCT p_partkey AS parent, ((p_partkey // 10) * 7 + 13 * k + 5) % ((SELECT count(*) FROM part) // 10) * 10 + p_partkey % 10 + 1 AS child FROM part, (SELECT unnest([0, 1, 2, 3]) AS k) WHERE p_partkey % 10 < 9{keep}"


_ROOTS = f"SELECT p_partkey AS partkey, p_name AS name FROM part WHERE p_brand = '{BRAND}'"
_WITH = f"supply AS ({_SUPPLY}), made_of AS ({_made(False)}), roots AS ({_ROOTS})"
_L1 = "SELECT parent, child, p_name AS name FROM roots JOIN made_of ON parent = partkey JOIN part ON p_partkey = child"
_TREE = f"""tree AS (SELECT partkey AS k, name, '1:' || {_P.format('partkey')} AS path, CAST(2 AS BIGINT) AS depth FROM roots
    UNION ALL SELECT m.child, p_name, t.path || '/3:0000000000/1:' || {_P.format('m.child')}, t.depth + 1 FROM tree t JOIN made_of m ON m.parent = t.k JOIN part ON p_partkey = m.child)"""
_NODES = f"""WITH RECURSIVE {_WITH}, {_TREE},
    sup AS (SELECT t.depth + 1 AS depth, t.path || '/1:0000000000/1:' || {_P.format('s.suppkey')} AS path, s_name FROM tree t JOIN supply s ON s.partkey = t.k JOIN supplier ON s_suppkey = s.suppkey)
    SELECT CAST(1 AS BIGINT) AS depth, '' AS path, 'db' AS tag, CAST(NULL AS VARCHAR) AS text UNION ALL SELECT depth, path, 'part', NULL FROM tree
    UNION ALL SELECT depth + 1, path || '/2:0000000000', 'pname', name FROM tree UNION ALL SELECT depth, path, 'supplier', NULL FROM sup
    UNION ALL SELECT depth + 1, path || '/1:0000000000', 'sname', s_name FROM sup"""
_LEVEL2 = "SELECT l.parent AS k0, l.child AS k1, m.child AS k2, p_name AS name FROM l1 l JOIN made_of m ON m.parent = l.child JOIN part ON p_partkey = m.child"
_IDS = "ids AS (SELECT parent, child, CAST(row_number() OVER (ORDER BY parent, child) AS BIGINT) AS path_id FROM (SELECT DISTINCT parent, child FROM l1))"
_CYCLIC = f"edges AS (SELECT * FROM made_of UNION ALL SELECT p_partkey, p_partkey - 9 FROM part WHERE p_partkey % 70 = 9)"
_E = "replace(replace(replace(replace(replace(coalesce({}, ''), '&', '&amp;'), '<', '&lt;'), '>', '&gt;'), '\"', '&quot;'), '''', '&apos;')"
_KEY = "'1:' || " + _P
_ITEM_ROWS = "SELECT DISTINCT l_orderkey, l_partkey AS part, CAST(l_quantity AS BIGINT) AS qty, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents, strftime(l_shipdate, '%Y-%m-%d') AS day FROM lineitem"
_ITEMS = f"SELECT l_orderkey AS k, string_agg('<item><part_no>' || part || '</part_no><qty>' || qty || '</qty><price>' || cents || '</price><ship>' || day || '</ship></item>', '' ORDER BY part * 100 + qty, CAST(part AS VARCHAR), CAST(qty AS VARCHAR), CAST(cents AS VARCHAR), day) AS x FROM ({_ITEM_ROWS}) GROUP BY 1"
_PLAIN_ITEMS = "SELECT l_orderkey AS k, string_agg('<item><part_no>' || part || '</part_no><qty>' || qty || '</qty></item>', '' ORDER BY part, qty) AS x FROM (SELECT DISTINCT l_orderkey, l_partkey AS part, CAST(l_quantity AS BIGINT) AS qty FROM lineitem) GROUP BY 1"



def _part_xml() -> str:
    """The part tree's text from the deepest level up: a part of level l, p_partkey % 10, has parts of the next level only."""
    address = f"CASE WHEN n_name = '{workloads.DOMESTIC}' THEN '<addr>' || addr || '</addr>' ELSE '<fornaddr><addr>' || addr || '</addr><nation>' || n_name || '</nation></fornaddr>' END"
    sup = f"""sup AS (SELECT s.partkey AS k, string_agg('<supplier><sname>' || {_E.format('s_name')} || '</sname><address>' || {address} || '</address></supplier>', '' ORDER BY s.suppkey) AS x
        FROM supply s JOIN (SELECT *, 'No.' || (s_suppkey * 37 % 900 + 100) || ' Depot Road' AS addr FROM supplier) ON s_suppkey = s.suppkey JOIN nation ON n_nationkey = s_nationkey GROUP BY 1)"""
    out = f"WITH {_WITH}, {sup}"
    for level in range(9, -1, -1):
        kids = f"(SELECT parent, string_agg(l.x, '' ORDER BY child) AS x FROM made_of JOIN l{level + 1} l ON l.k = child GROUP BY 1)" if level < 9 else "(SELECT -1 AS parent, '' AS x)"
        out += f", l{level} AS (SELECT p_partkey AS k, '<part>' || coalesce(s.x, '') || '<pname>' || {_E.format('p_name')} || '</pname>' || coalesce(c.x, '') || '</part>' AS x FROM part LEFT JOIN sup s ON s.k = p_partkey LEFT JOIN {kids} c ON c.parent = p_partkey WHERE p_partkey % 10 = {level})"
    union = " UNION ALL ".join(f"SELECT * FROM l{i}" for i in range(10))
    return f"{out} SELECT {_KEY.format('partkey')} AS key, x AS xml FROM roots JOIN ({union}) a ON a.k = partkey"


ORACLES = {
    "q_supply_pairs": _SUPPLY_ALL,
    "q_supply_top4": _SUPPLY,
    "q_made_of_sparse": _made(False),
    "q_made_of_full": _made(True),
    "q_root_parts": _ROOTS,
    "q_supplier_star": f"WITH {_WITH} SELECT r.partkey, s.suppkey, s_name AS sname, r.name AS pname FROM roots r JOIN supply s ON s.partkey = r.partkey JOIN supplier ON s_suppkey = s.suppkey",
    "q_address_choice": f"SELECT s_suppkey AS suppkey, CAST(CASE WHEN n_name = '{workloads.DOMESTIC}' THEN 1 ELSE 2 END AS BIGINT) AS branch, 'No.' || (s_suppkey * 37 % 900 + 100) || ' Depot Road' AS addr, CASE WHEN n_name <> '{workloads.DOMESTIC}' THEN n_name END AS nation FROM supplier JOIN nation ON n_nationkey = s_nationkey",
    "q_narrow_level1": f"WITH {_WITH} {_L1}",
    "q_narrow_level2": f"WITH {_WITH}, l1 AS ({_L1}) {_LEVEL2}",
    "q_level2_over_anchor": f"WITH {_WITH}, l1 AS ({_L1}) {_LEVEL2}",
    "q_outer_union_two_branches": f"WITH {_WITH} SELECT r.partkey, r.name, s.suppkey, s_name AS sname, 'supplier' AS branch, CAST(NULL AS BIGINT) AS child, CAST(NULL AS VARCHAR) AS cname FROM roots r LEFT JOIN supply s ON s.partkey = r.partkey LEFT JOIN supplier ON s_suppkey = s.suppkey UNION ALL SELECT parent, NULL, NULL, NULL, 'part', child, name FROM ({_L1})",
    "q_key_dictionary_dense": f"WITH {_WITH}, l1 AS ({_L1}), {_IDS} SELECT * FROM ids",
    "q_compressed_level2": f"WITH {_WITH}, l1 AS ({_L1}), {_IDS} SELECT path_id, m.child AS k2, p_name AS name FROM ids i JOIN made_of m ON m.parent = i.child JOIN part ON p_partkey = m.child",
    "q_inverse_keys": f"WITH {_WITH}, l1 AS ({_L1}), {_IDS} SELECT DISTINCT path_id, i.parent, i.child FROM ids i JOIN made_of m ON m.parent = i.child JOIN part ON p_partkey = m.child",
    **{k: _NODES for k in ("q_part_tree_nodes", "q_part_tree_unfold1", "q_part_tree_unfold10", "q_part_tree_adaptive", "q_part_tree_composite_keys", "q_part_tree_no_anchors", "q_part_tree_unfold3", "q_part_tree_catalyst", "q_part_tree_single_union", "q_part_tree_singletons")},
    "q_part_tree_depth_counts": f"WITH RECURSIVE {_WITH}, {_TREE} SELECT depth - 2 AS level, count(*) AS n FROM tree GROUP BY 1",
    "q_recursive_sql": f"WITH RECURSIVE {_WITH}, t AS (SELECT partkey, {_P.format('partkey')} AS path, CAST(0 AS BIGINT) AS depth FROM roots UNION ALL SELECT m.child, t.path || '/' || {_P.format('m.child')}, t.depth + 1 FROM t JOIN made_of m ON m.parent = t.partkey) SELECT depth, path, partkey FROM t",
    "q_region_xml": f"""WITH o AS (SELECT o_custkey AS k, string_agg('<order><okey>' || o_orderkey || '</okey><odate>' || strftime(o_orderdate, '%Y-%m-%d') || '</odate><total>' || CAST(round(o_totalprice * 100) AS BIGINT) || '</total></order>', '' ORDER BY o_orderkey) AS x FROM orders GROUP BY 1),
        c AS (SELECT c_nationkey AS k, string_agg('<customer><cname>' || {_E.format('c_name')} || '</cname>' || coalesce(x, '') || '</customer>', '' ORDER BY c_custkey) AS x FROM customer LEFT JOIN o ON o.k = c_custkey GROUP BY 1),
        n AS (SELECT n_regionkey AS k, string_agg('<nation><nname>' || {_E.format('n_name')} || '</nname>' || coalesce(x, '') || '</nation>', '' ORDER BY n_nationkey) AS x FROM nation LEFT JOIN c ON c.k = n_nationkey GROUP BY 1)
        SELECT {_KEY.format('r_regionkey')} AS key, '<region><rname>' || {_E.format('r_name')} || '</rname>' || coalesce(x, '') || '</region>' AS xml FROM region LEFT JOIN n ON n.k = r_regionkey""",
    "q_order_xml": f"SELECT {_KEY.format('o_orderkey')} AS key, '<order><okey>' || o_orderkey || '</okey>' || coalesce(x, '') || '</order>' AS xml FROM orders LEFT JOIN ({_ITEMS}) i ON i.k = o_orderkey",
    "q_order_constructors": f"SELECT o_orderkey AS okey, '<order><okey>' || o_orderkey || '</okey>' || coalesce(x, '') || '</order>' AS xml FROM orders LEFT JOIN ({_PLAIN_ITEMS}) i ON i.k = o_orderkey",
    "q_nation_supply_xml": f"""WITH supply AS ({_SUPPLY}), o AS (SELECT suppkey AS k, string_agg('<offer><pname>' || {_E.format('p_name')} || '</pname><qty>' || availqty || '</qty></offer>', '' ORDER BY partkey) AS x FROM supply JOIN part ON p_partkey = partkey GROUP BY 1),
        v AS (SELECT s_nationkey AS k, string_agg('<vendor><sname>' || {_E.format('s_name')} || '</sname>' || coalesce(x, '') || '</vendor>', '' ORDER BY s_suppkey) AS x FROM supplier LEFT JOIN o ON o.k = s_suppkey GROUP BY 1)
        SELECT {_KEY.format('n_nationkey')} AS key, '<nation><nname>' || {_E.format('n_name')} || '</nname>' || coalesce(x, '') || '</nation>' AS xml FROM nation LEFT JOIN v ON v.k = n_nationkey""",
    "q_thread_nodes": f"""WITH RECURSIVE t AS (SELECT conv_id, turn, role, text, '1:' || {_P.format('conv_id')} AS path, CAST(2 AS BIGINT) AS depth FROM conversations WHERE turn = 0
        UNION ALL SELECT c.conv_id, c.turn, c.role, c.text, t.path || '/2:0000000000/1:' || {_P.format('c.turn')}, t.depth + 1 FROM t JOIN conversations c ON c.conv_id = t.conv_id AND c.turn = t.turn + 1)
        SELECT CAST(1 AS BIGINT) AS depth, '' AS path, 'threads' AS tag, CAST(NULL AS VARCHAR) AS text UNION ALL SELECT depth, path, 'turn', NULL FROM t UNION ALL SELECT depth + 1, path || '/1:0000000000', 'said', NULL FROM t
        UNION ALL SELECT depth + 2, path || '/1:0000000000/' || CASE role WHEN 'user' THEN 1 WHEN 'assistant' THEN 2 ELSE 3 END || ':0000000000', role, text FROM t""",
    "q_assembly_nodes": f"WITH RECURSIVE {_WITH}, {_TREE} SELECT 2 * depth - 2 AS depth, count(*) AS n FROM tree GROUP BY 1",
    "q_conformance_ok": "SELECT '' AS path, '' AS tag, '' AS reason WHERE false",
    "q_conformance_broken": f"SELECT path, tag, 'children not in the content model' AS reason FROM ({_NODES}) WHERE tag = 'supplier'",
    "q_entity_collapse": f"SELECT CASE WHEN tag IN ('pname', 'sname') THEN 'text' ELSE 'element' END AS kind, count(*) AS n FROM ({_NODES}) GROUP BY 1 UNION ALL SELECT 'entity', 2 * count(*) FILTER (tag = 'part') + count(*) FILTER (tag = 'supplier') FROM ({_NODES})",
    "q_cycle_states": f"""WITH RECURSIVE {_WITH}, {_CYCLIC}, r AS (SELECT partkey AS k FROM roots UNION SELECT child FROM r JOIN edges ON parent = r.k),
        back AS (SELECT k AS a, child AS b FROM r JOIN edges ON parent = k), c AS (SELECT a, b FROM back UNION SELECT c.a, back.b FROM c JOIN back ON back.a = c.b), core AS (SELECT a FROM c WHERE a = b)
        SELECT a AS partkey FROM core UNION SELECT c.a FROM c JOIN core ON core.a = c.b""",
    "q_terminates": f"WITH RECURSIVE {_WITH}, r AS (SELECT partkey AS k FROM roots UNION SELECT child FROM r JOIN made_of ON parent = r.k), back AS (SELECT k AS a, child AS b FROM r JOIN made_of ON parent = k), c AS (SELECT a, b FROM back UNION SELECT c.a, back.b FROM c JOIN back ON back.a = c.b) SELECT count(*) = 0 AS terminates FROM c WHERE a = b",
    "q_shared_states": f"WITH RECURSIVE {_WITH}, r AS (SELECT partkey AS k FROM roots UNION SELECT child FROM r JOIN made_of ON parent = r.k) SELECT 'part' AS symbol, count(*) AS n FROM r UNION ALL SELECT 'parts', count(*) FROM r UNION ALL SELECT 'supplier', count(DISTINCT s.suppkey) FROM r JOIN supply s ON s.partkey = r.k",
    "q_abort_candidates": "SELECT s_suppkey, count(n_nationkey) AS n FROM supplier LEFT JOIN (SELECT * FROM nation WHERE n_regionkey = 0) ON n_nationkey = s_nationkey GROUP BY 1 HAVING count(n_nationkey) <> 1",
    "q_event_feed": "SELECT event_type AS tag, strftime(ts, '%Y-%m-%d') AS text, count(*) AS n FROM events GROUP BY 1, 2",
    "q_doc_label_xml": f"SELECT {_KEY.format('d.doc_id')} AS key, '<doc><lang>' || lang || '</lang><src>' || {_E.format('source')} || '</src><body>' || {_E.format('text')} || '</body><mark>' || CASE WHEN quality IS NULL THEN '<none></none>' ELSE '<graded><quality>' || quality || '</quality><toxic>' || toxic || '</toxic></graded>' END || '</mark></doc>' AS xml FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id",
    "q_vector_components": "SELECT vec_id, CAST(i - 1 AS BIGINT) AS pos, CAST(CAST(round(CAST(embedding[i] AS FLOAT) * CAST(1000 AS FLOAT)) AS BIGINT) AS VARCHAR) AS text FROM (SELECT vec_id, embedding, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings)",
    "q_item_xml": f"SELECT {_KEY.format('item_id')} AS key, '<item>' || {_E.format('text')} || '</item>' AS xml FROM benchmark",
    "q_escape_text": f"SELECT page_id, {_E.format('html')} AS xml FROM pages",
    "q_size_report": f"WITH {_WITH}, s AS (SELECT r.partkey, s.suppkey FROM roots r LEFT JOIN supply s ON s.partkey = r.partkey), l1 AS ({_L1}) SELECT 'outer union' AS path_table, CAST(6 * ((SELECT count(*) FROM s) + (SELECT count(*) FROM l1)) AS BIGINT) AS cells, CAST((SELECT sum(CASE WHEN suppkey IS NULL THEN 4 ELSE 2 END) FROM s) + 3 * (SELECT count(*) FROM l1) AS BIGINT) AS nulls UNION ALL SELECT 'narrow supplier', 4 * (SELECT count(*) FROM s WHERE suppkey IS NOT NULL), 0 UNION ALL SELECT 'narrow part', 3 * (SELECT count(*) FROM l1), 0",
    "q_narrow_suppliers": f"WITH {_WITH} SELECT r.partkey, s.suppkey, s_name AS sname FROM roots r JOIN supply s ON s.partkey = r.partkey JOIN supplier ON s_suppkey = s.suppkey",
    "q_part_tree_full_depth4": f"WITH RECURSIVE made_of AS ({_made(True)}), roots AS ({_ROOTS}), t AS (SELECT partkey AS k, CAST(0 AS BIGINT) AS level FROM roots UNION ALL SELECT m.child, level + 1 FROM t JOIN made_of m ON m.parent = t.k WHERE level < 4) SELECT level, count(*) AS n FROM t GROUP BY 1",
    "q_part_tree_all_brands": f"WITH RECURSIVE {_WITH.replace(_ROOTS, 'SELECT p_partkey AS partkey, p_name AS name FROM part')}, t AS (SELECT partkey AS k, CAST(2 AS BIGINT) AS depth FROM roots UNION ALL SELECT m.child, t.depth + 1 FROM t JOIN made_of m ON m.parent = t.k), s AS (SELECT depth + 1 AS depth FROM t JOIN supply ON partkey = t.k), a AS (SELECT CAST(1 AS BIGINT) AS depth, 'db' AS tag UNION ALL SELECT depth, 'part' FROM t UNION ALL SELECT depth + 1, 'pname' FROM t UNION ALL SELECT depth, 'supplier' FROM s UNION ALL SELECT depth + 1, 'sname' FROM s) SELECT depth, tag, count(*) AS n FROM a GROUP BY 1, 2",
    "q_star_ties": """SELECT CAST(c_nationkey AS BIGINT) AS nation, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment, '{"segment":"' || c_mktsegment || '","name":"' || c_name || '"}') AS nth, c_name AS name FROM (SELECT DISTINCT c_nationkey, c_mktsegment, c_name FROM customer)""",
    "q_conformance_orphans": f"SELECT path, 'sname' AS tag, 'no parent' AS reason FROM ({_NODES}) WHERE tag = 'supplier'",
    "q_document_pieces": f"SELECT path AS key, CASE WHEN tag IN ('pname', 'sname') THEN '<' || tag || '>' || {_E.format('text')} || '</' || tag || '>' ELSE '<' || tag || '>' END AS xml FROM ({_NODES}) UNION ALL SELECT CASE WHEN path = '' THEN '' ELSE path || '/' END || '2147483647:9223372036', '</' || tag || '>' FROM ({_NODES}) WHERE tag NOT IN ('pname', 'sname')",
    "q_thread_xml": f"""SELECT {_KEY.format('conv_id')} AS key, string_agg('<turn><said><' || role || '>' || {_E.format('text')} || '</' || role || '></said>', '' ORDER BY turn) || repeat('</turn>', CAST(count(*) AS INTEGER)) AS xml FROM conversations GROUP BY conv_id""",
    "q_page_xml": f"SELECT {_KEY.format('page_id')} AS key, '<page><url>' || {_E.format('url')} || '</url><markup>' || {_E.format('html')} || '</markup></page>' AS xml FROM pages",
    "q_office_xml": f"SELECT {_KEY.format('s_suppkey')} AS key, '<office><name>' || {_E.format('s_name')} || '</name><place>' || CASE WHEN n_name = '{workloads.DOMESTIC}' THEN 'home' ELSE n_name END || '</place></office>' AS xml FROM supplier JOIN nation ON n_nationkey = s_nationkey",
    "q_lookup_xml": f"SELECT {_KEY.format('s_suppkey')} AS key, '<entry><name>' || {_E.format('s_name')} || '</name><found>' || n_name || '</found></entry>' AS xml FROM supplier JOIN nation ON n_nationkey = s_nationkey",
    "q_republished_xml": "WITH t AS (SELECT n_name AS nation, r_name AS region FROM nation JOIN region ON r_regionkey = n_regionkey) SELECT nation, 'title' AS tag, nation AS text FROM t UNION ALL SELECT nation, 'part', region FROM t",
    "q_static_publish": "SELECT * FROM (SELECT unnest(['geo', 'region', 'rname', 'nation', 'nname', 'customer', 'cname', 'order', 'okey', 'odate', 'total']) AS tag, unnest([1, (SELECT count(*) FROM region), (SELECT count(*) FROM region), (SELECT count(*) FROM nation), (SELECT count(*) FROM nation), (SELECT count(*) FROM customer), (SELECT count(*) FROM customer), (SELECT count(*) FROM orders), (SELECT count(*) FROM orders), (SELECT count(*) FROM orders), (SELECT count(*) FROM orders)]) AS n)",
    "q_template_publish": "SELECT '<nation><n_nationkey>' || n_nationkey || '</n_nationkey><n_name>' || n_name || '</n_name></nation>' AS xml FROM nation",
    "q_tree_query": "SELECT CAST(r_regionkey AS BIGINT) AS region, 'region.name' AS tag, r_name AS text FROM region UNION ALL SELECT CAST(n_regionkey AS BIGINT), 'nation.name', n_name FROM nation",
    "q_shared_counts": f"WITH RECURSIVE {_WITH}, {_TREE} SELECT 'part' AS symbol, count(*) AS n FROM tree UNION ALL SELECT 'supplier', count(*) FROM tree JOIN supply ON partkey = k",
    "q_stream_windows": """WITH m AS (SELECT date_trunc('day', max(ts)) AS last FROM events) SELECT strftime(ts, '%Y-%m-%d') AS day, user_id, count(*) AS n, CAST(13 + sum(33 + length(event_type) + length(CAST(event_id AS VARCHAR))) AS BIGINT) AS length FROM events, m WHERE date_trunc('day', ts) < last GROUP BY 1, 2""",
    "q_part_xml": _part_xml(),
} | operators.ORACLES
