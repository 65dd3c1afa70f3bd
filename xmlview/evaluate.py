"""Recursive publishing in rounds: unfold, choose fragments and anchors, run the fragment queries, until no leaf gives tuples.

A fragment's query is an outer union with one branch for each group of its template nodes that share their tuples: a star's child, say, and all
that it holds once. Its rows are path tuples: the id of the nearest stored ancestor, the steps from there, the branch, and a text column
for each text node of the fragment, null in other branches. A parent without children stays, as its own branch has it. Node rows are
made from path tuples when the result is read, and ids are turned back into whole paths there and then, once a round.
"""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from .dtd import recursive_types
from .grammar import PARAMETER, STEP, Copy, EmptyRule, SeqRule, TextRule, ViewGrammar, bind, collapse_entities, root_frontier, step, steps
from .lineage import Store, collect_garbage, stored, together, unioned
from .plans.choice import fragmentation
from .plans.costs import Costs, Weights, probe
from .plans.template import TemplateTree, is_join, unfold


class DepthExceeded(RuntimeError):
    """The view didn't end within the allowed rounds or rows."""


@dataclass
class EvalOptions:
    depth: int = 8
    adaptive_depth: bool = False
    fragmenting: str = "greedy"
    anchors: str = "dp"
    path_ids: str = "plain"
    """Ids of stored tuples: dense or sparse follow the order of the keys, by a range sort; plain ones don't, and cost nothing; off keeps the keys."""
    statistics: str = "model"
    """Costs from the grammar's fan-outs, or from Catalyst's estimates of each node's query: catalyst."""
    weights: Weights = field(default_factory=Weights)
    checks: bool = True
    max_rounds: int = 50
    max_rows: int = 1 << 40
    one_job: bool = True
    """Write the fragments of a round as one table in one job; else each as its own, as a client of a database would."""
    stop_after: int | None = None
    """Rounds after which to stop without an error, for depth-bounded experiments."""


@dataclass(frozen=True)
class Emitted:
    """A node that a path tuple stands for: the steps below the tuple's path, and what else its row holds."""

    slots: tuple[int, ...]
    tag: str
    kind: str
    depth: int
    up: int
    to_root: bool
    text: int | None
    """The number of the text column."""


class Wholes:
    """What the ids of a round stand for, (pid, whole, depth, up): one join for each wave of stored tables, whose result is stored when first asked for.

    A wave's tables hang on those of the wave before it, and the first on dictionary. Joins that are built anew for every table and every reader
    make plans that grow with the square of the depth, all of which the driver holds; so the tables of a wave, and the waves, are one scan each as well.
    """

    def __init__(self, dictionary: DataFrame, store: Store):
        self.made: list[list[DataFrame]] = []
        self.store, self.known = store, [dictionary]

    def add(self, wave: int, made: DataFrame) -> None:
        """made: (path_id, pid, path, ...), a table of the wave."""
        if wave == len(self.made):
            self.made.append([])
        self.made[wave].append(made)

    def upto(self, wave: int) -> DataFrame:
        """The ids of one wave; of the dictionary for -1."""
        while len(self.known) < wave + 2:
            ids = together(self.made[len(self.known) - 1], ["path_id", "pid", "path"])
            self.known.append(self.store.put(ids.join(self.known[-1], "pid").select(F.col("path_id").alias("pid"), F.concat("whole", "path").alias("whole"), "depth", "up")))
        return self.known[wave + 1]

    def all(self) -> DataFrame:
        return together([self.upto(i) for i in range(-1, len(self.made))], ["pid", "whole", "depth", "up"])


@dataclass
class PathTable:
    """tuples: (pid, path, branch, text columns); branches: the nodes of each branch's tuples; whole: what the ids stand for."""

    tuples: DataFrame
    branches: dict[int, list[Emitted]]
    whole: Wholes

    def nodes(self) -> DataFrame:
        """(path, depth, up, tag, kind, text) of each node."""
        step_ = "named_struct('slot', {}, 'ord', 0L, 'rest', CAST(NULL AS STRING))"

        def row(n: Emitted) -> str:
            slots = ", ".join(step_.format(i) for i in n.slots)
            text = "CAST(NULL AS INT)" if n.text is None else n.text
            return f"named_struct('slots', CAST(array({slots}) AS array<{STEP}>), 'depth', {n.depth}, 'up', {n.up}, 'to_root', {n.to_root}, 'tag', '{n.tag}', 'kind', '{n.kind}', 'text', {text})"

        # What a branch stands for is a constant that rows look up: as code for each branch, it would grow with the template, in the driver too.
        first = min(self.branches)
        made = ", ".join(f"array({', '.join(map(row, self.branches[b]))})" for b in range(first, first + len(self.branches)))
        texts = [n.text for found in self.branches.values() for n in found if n.text is not None]
        text = f"CASE n.text {' '.join(f'WHEN {i} THEN t{i}' for i in texts)} END" if texts else "CAST(NULL AS STRING)"
        full = self.tuples.join(self.whole.all().withColumnsRenamed({"depth": "depth_", "up": "up_"}), "pid")
        full = full.selectExpr("concat(whole, path) AS path", "depth_", "up_", *(f"t{i}" for i in texts), f"explode(array({made})[branch - {first}]) AS n")
        return full.selectExpr("concat(path, n.slots) AS path", "depth_ + n.depth AS depth", "n.up + IF(n.to_root, up_, 0) AS up", "n.tag AS tag", "n.kind AS kind", f"{text} AS text")


@dataclass
class Result:
    """What an evaluation stored and did."""

    tables: list[PathTable]
    store: Store
    rounds: int
    queries: int
    anchors: int
    joins: int
    estimated: float
    rows: int

    @property
    def nodes(self) -> DataFrame:
        """(path, depth, up, tag, kind, text), entities included; up: how many steps above lies the parent that isn't an entity."""
        found = unioned([t.nodes() for t in self.tables])
        collect_garbage(self.store.spark)
        return found


def assign_path_ids(df: DataFrame, keys: list[str], dense: bool = True, put: Callable[[DataFrame], DataFrame] = stored, first: int = 1, distinct: bool = True) -> DataFrame:
    """The rows with a path_id in the order of the keys: ranges are sorted in parallel and numbered from their counts, never in one partition.

    With distinct, just the different keys. Sparse ids only need the range sort. The result is stored: a recomputed table might be numbered anew.
    """
    rows = df.select(*keys).distinct() if distinct else df
    numbered = put(rows.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("sparse_id", F.monotonically_increasing_id()))
    if not dense:
        return numbered.withColumn("path_id", F.col("sparse_id") + first).drop("sparse_id")
    part = F.shiftright("sparse_id", 33)
    sizes = numbered.groupBy(part.alias("part")).count().orderBy("part").collect()
    start, base = {}, first
    for r in sizes:
        start[r.part], base = base, base + r["count"]
    if not start:
        return numbered.withColumnRenamed("sparse_id", "path_id")
    # One number for each partition of the sort: bounded by the shuffle partitions, not by the data.
    offsets = F.create_map(*[F.lit(x).cast("bigint") for kv in start.items() for x in kv])
    return numbered.withColumn("path_id", offsets[part] + F.col("sparse_id").bitwiseAND(F.lit((1 << 33) - 1))).drop("sparse_id")


def expand_keys(df: DataFrame, dictionary: DataFrame, on: str = "path_id") -> DataFrame:
    """The rows with the keys that their path id stands for."""
    return df.join(dictionary, on)


def outer_union(branches: list[tuple[object, DataFrame]], keys: list[str], ordered: bool = True) -> DataFrame:
    """One wide table of all branches, padded with nulls and, if ordered, sorted by the keys within ranges of them; branch tells them apart."""
    tagged = [b.withColumn("branch", F.lit(name)) for name, b in branches]
    # Padded once each: padding what is united already, branch by branch, makes a plan that grows with the square of their number.
    own = [{f.name: f.dataType for f in b.schema} for b in tagged]
    kinds = {c: kind for b in reversed(own) for c, kind in b.items()}
    columns = list(dict.fromkeys(c for b in own for c in b))
    wide = unioned([b.select(*(F.col(f"`{c}`") if c in mine else F.lit(None).cast(kinds[c]).alias(c) for c in columns)) for b, mine in zip(tagged, own)])
    return wide.repartitionByRange(*keys, "branch").sortWithinPartitions(*keys, "branch") if ordered else wide


class _Round:
    """One template tree over one stored handle: its frontiers, branches and stored tables."""

    def __init__(self, vg: ViewGrammar, tree: TemplateTree, handle: DataFrame, checks: bool, needed: dict[str, set[str]]):
        self.vg, self.tree, self.checks, self.needed = vg, tree, checks, needed
        self.base: dict[int, DataFrame] = {0: handle}
        self.depth, self.up = {0: 0}, {0: (0, True)}
        for n in tree.nodes[1:]:
            above = tree.nodes[n.parent].symbol in vg.dtd.entities
            self.depth[n.id] = self.depth[n.parent] + (n.symbol not in vg.dtd.entities)
            steps_, root = self.up[n.parent]
            self.up[n.id] = (steps_ + 1, root) if above else (1, False)

    def frontier(self, node: int) -> DataFrame:
        """The tuples of a template node, by the rules on the way from the nearest stored one above it."""
        if node in self.base:
            return self.base[node]
        n = self.tree.nodes[node]
        above = self.tree.nodes[n.parent].symbol
        return step(self.frontier(n.parent), self.vg, above, n.slot, n.symbol, n.function, self.checks, self.needed[n.symbol])

    def joins(self, node: int) -> int:
        count = 0
        while node not in self.base:
            count += is_join(self.tree.nodes[node].function)
            node = self.tree.nodes[node].parent
        return count

    def groups(self, own: set[int]) -> dict[int, list[tuple[int, tuple[int, ...], dict[str, str]]]]:
        """The nodes of a fragment by the first of those that share its tuples: (node, steps from there, its members as expressions over that one's)."""
        vg, out, home = self.vg, {}, {}
        for i in sorted(own):
            n = self.tree.nodes[i]
            if n.parent in home and isinstance(vg.rules[self.tree.nodes[n.parent].symbol], SeqRule) and isinstance(n.function, Copy):
                head, slots, env = home[n.parent]
                mine = {m: PARAMETER.sub(lambda x, env=env: f"({env[x[1]]})", n.function.members[m]) for m in vg.attributes.get(n.symbol, ()) if m in self.needed[n.symbol]}
                home[i] = (head, (*slots, n.slot), mine)
            else:
                home[i] = (i, (), {m: bind(f":{m}") for m in vg.attributes.get(n.symbol, ()) if m in self.needed[n.symbol]})
            out.setdefault(home[i][0], []).append((i, *home[i][1:]))
        return out

    def branches(self, own: set[int], number: int) -> list[tuple[int, DataFrame, list[Emitted], int]]:
        """(branch, tuples, nodes, joins) of a fragment."""
        out = []
        for head, members in self.groups(own).items():
            texts, emitted = [], []
            for i, slots, env in members:
                n, rule = self.tree.nodes[i], self.vg.rules[self.tree.nodes[i].symbol]
                column = None
                if isinstance(rule, TextRule):
                    column = i
                    texts.append(F.expr(env[rule.member]).cast("string").alias(f"t{i}"))
                kind = "entity" if n.symbol in self.vg.dtd.entities else "element" if column is None else "text"
                emitted.append(Emitted(slots, n.symbol, kind, self.depth[i], *self.up[i], column))
            out.append((number + len(out), self.frontier(head).select("pid", "path", *texts), emitted, self.joins(head)))
        return out


def evaluate(vg: ViewGrammar, spark: SparkSession, options: EvalOptions | None = None) -> Result:
    """All nodes of the view. The relations that its queries name must be views of the session."""
    o = options or EvalOptions()
    store = Store(spark)
    recursive = {s for group in recursive_types(vg.dtd) for s in group}
    needed = vg.needed()
    handles: list[tuple[str, DataFrame, float]] = [(vg.dtd.root, root_frontier(spark), 1.0)]
    dictionary = spark.createDataFrame([(0, [], 1, 0)], f"pid bigint, whole array<{STEP}>, depth int, up int")
    tables: list[PathTable] = []
    rounds = queries = anchored = joins = rows = 0
    estimated, depth, first = 0.0, o.depth, True
    plans: dict[tuple[str, int], tuple] = {}
    next_id = 1
    codes: dict[int, tuple[int, int]] = {0: (1, 0)}

    def keep(frame: DataFrame, number: int) -> tuple[DataFrame, DataFrame | None, int]:
        """The stored tuples under ids of their own, their ids with what they stand for, and how many they are. number: of the stored table."""
        members = [c for c in frame.columns if c.startswith("m_")]
        if o.path_ids == "off":
            kept, n = store.counted(frame)
            return kept, None, n
        # Ids of a stored table lie in a range of its own: 2**19 partitions of 2**33 rows, 2**11 tables.
        start = (number << 52) + 1
        if o.path_ids == "plain":
            kept, n = store.counted(frame.withColumn("path_id", F.monotonically_increasing_id() + start))
        else:
            kept = assign_path_ids(frame, ["pid", "path"], o.path_ids == "dense", store.put, start, False)
            n = kept.count()
        return kept.selectExpr("path_id AS pid", f"CAST(array() AS array<{STEP}>) AS path", *members), kept, n

    # Stored tables that don't build on one another are written side by side.
    pool = ThreadPoolExecutor(4)
    while handles:
        if rounds == o.max_rounds:
            raise DepthExceeded(f"not done after {rounds} rounds: the data may be cyclic")
        rounds += 1
        final = rounds == o.stop_after
        following: list[tuple[str, DataFrame, Callable[[], DataFrame] | None, int]] = []
        branches: list[list[tuple[int, DataFrame, list[Emitted], int]]] = []
        whole = Wholes(dictionary, store)
        following_codes: dict[tuple[int, int], int] = {}
        for symbol, handle, size in handles:
            tree = unfold(vg, symbol, depth, recursive)
            r = _Round(vg, tree, handle, o.checks, needed)
            costs = Costs.modelled(tree, vg, o.weights, size) if o.statistics == "model" else Costs.probed(tree, vg, o.weights, {n.id: probe(r.frontier(n.id)) for n in tree.nodes})
            # All modelled costs are in proportion to the rows at the root, so one choice holds for every round with the same tree.
            # From the second round on, the root of the tree is what is stored already.
            shape = (symbol, depth, first)
            if shape not in plans or o.statistics != "model":
                plans[shape] = fragmentation(costs, o.fragmenting, o.anchors, None if first else 0)
            fragments, anchors = plans[shape]
            estimated += costs.total(fragments, anchors, None if first else 0)
            at = 0
            wave = [a for a in sorted(anchors if final else anchors | tree.open) if a]
            while wave:
                # Of the nodes to store, those with no other above them that is still to be stored.
                now = [a for a in wave if not set(tree.path(a)[:-1]) & set(wave)]
                wave = [a for a in wave if a not in now]
                joins += sum(r.joins(a) for a in now)
                made_now = list(pool.map(lambda x: keep(*x), [(r.frontier(a), next_id + i) for i, a in enumerate(now)]))
                for number, (a, (kept_a, made, n)) in enumerate(zip(now, made_now), next_id):
                    r.base[a] = kept_a
                    anchored += a in anchors
                    if made is not None:
                        whole.add(at, made)
                    to_parent, root = r.up[a]
                    if a in tree.open and not final and made is None:
                        code = {c: following_codes.setdefault((d + r.depth[a], to_parent + (u if root else 0)), len(following_codes)) for c, (d, u) in codes.items()}
                        recoded = F.create_map(*[F.lit(x).cast("bigint") for kv in code.items() for x in kv])
                        following.append((tree.nodes[a].symbol, r.base[a].withColumn("pid", recoded[F.col("pid")]), None, n))
                    elif a in tree.open and not final:

                        def ends(w=whole, at=at, number=number, depth=r.depth[a], to_parent=to_parent, root=root) -> DataFrame:
                            own = w.upto(at).where(F.shiftright(F.col("pid") - 1, 52) == number)
                            return own.withColumn("depth", F.col("depth") + depth).withColumn("up", F.lit(to_parent) + (F.col("up") if root else 0))

                        following.append((tree.nodes[a].symbol, r.base[a], ends, n))
                next_id += len(now)
                at += 1
                collect_garbage(spark)
            for fragment in fragments:
                own = {i for i in fragment if first or i != 0}
                if own:
                    queries += 1
                    found = r.branches(own, sum(map(len, branches)))
                    joins += sum(b[3] for b in found)
                    branches.append(found)
        jobs = [sum(branches, [])] if o.one_job else branches
        wide = [outer_union([(b, t) for b, t, _, _ in job], ["pid", "path"], False) for job in jobs if job]
        writing = [pool.submit(store.put, w) for w in wide]
        first = False
        # Empty leaves end here; the rest starts the next round.
        alive = [(s, f, e, n) for s, f, e, n in following if n]
        total = sum(n for *_, n in alive)
        rows += total
        if total > o.max_rows:
            raise DepthExceeded(f"{total} open nodes exceed max_rows")
        if alive and o.path_ids != "off":
            dictionary = store.put(unioned([e() for _, _, e, _ in alive]))
        elif alive:
            # Whole paths stay with the tuples; a code tells what they lack, the depth and the parent's place.
            codes = {c: v for v, c in following_codes.items()}
            dictionary = spark.createDataFrame([(c, [], *v) for c, v in codes.items()], dictionary.schema)
        tables += [PathTable(t.result(), {b: e for b, _, e, _ in job}, whole) for t, job in zip(writing, (j for j in jobs if j))]
        merged: dict[str, list[tuple[DataFrame, int]]] = {}
        for s, f, _, n in alive:
            merged.setdefault(s, []).append((f, n))
        handles = [(s, reduce(DataFrame.unionAll, [f for f, _ in v]), float(sum(n for _, n in v))) for s, v in merged.items()]
        if o.adaptive_depth:
            # Leaves that survive well promise full levels below; few survivors, empty ones.
            depth = depth + 2 if following and len(alive) == len(following) else max(2, depth - 2)
    pool.shutdown()
    return Result(tables, store, rounds, queries, anchored, joins, estimated, rows)


def publish(vg: ViewGrammar, spark: SparkSession, options: EvalOptions | None = None) -> DataFrame:
    """The document's nodes without entities: (path, depth, up, tag, kind, text)."""
    return collapse_entities(evaluate(vg, spark, options).nodes)


def shared_states(vg: ViewGrammar, spark: SparkSession, max_rounds: int | None = None, store: Store | None = None) -> tuple[DataFrame, DataFrame]:
    """The distinct (symbol, attribute) states that occur in the view, and its edges between them; paths are never enumerated.

    Returns states (sid, symbol, members) and edges (src, dst, slot), text and empty leaves left out. Semi-naive: each round expands the states
    that are new, in one job for all symbols, whose edges are stored with the states that they lead to; a state space is finite, so this ends.
    """
    store = store or Store(spark)
    leaf = {s for s, r in vg.rules.items() if isinstance(r, (TextRule, EmptyRule))}
    types: dict[str, str] = {}

    def keyed(frame: DataFrame, symbol: str) -> DataFrame:
        own = vg.attributes.get(symbol, ())
        types.setdefault(symbol, ", ".join(f"`{m}` {frame.schema[f'm_{m}'].dataType.simpleString()}" for m in own))
        members = F.to_json(F.struct(*(F.col(f"m_{m}").alias(m) for m in own)), {"ignoreNullFields": "false"}) if own else F.lit("{}")
        return frame.select(F.lit(symbol).alias("symbol"), members.alias("members"), F.sha2(F.concat(F.lit(symbol + "|"), members), 256).alias("sid"), "src", "slot")

    def frontier(fresh: DataFrame, symbol: str) -> DataFrame:
        """New states as a frontier: the state stands in the place of a stored ancestor's id."""
        mine = fresh.where(F.col("symbol") == symbol)
        if types[symbol]:
            mine = mine.withColumn("v", F.from_json("members", types[symbol]))
        return mine.select(F.col("sid").alias("pid"), steps([]).alias("path"), *(F.col("v")[m].alias(f"m_{m}") for m in vg.attributes.get(symbol, ())))

    def expand(frame: DataFrame, symbol: str, on_way: frozenset[str]) -> list[DataFrame]:
        """The states below a frontier, and through copies those further below: a copy is no job of its own."""
        out = []
        for slot, child, f in vg.edges(symbol):
            if child not in leaf:
                below = step(frame, vg, symbol, slot, child, f, False)
                state = keyed(below.withColumnRenamed("pid", "src").withColumn("slot", F.lit(slot)), child)
                out.append(state)
                if isinstance(f, Copy) and child not in on_way and isinstance(vg.rules[symbol], SeqRule):
                    further.add(child)
                    out += expand(frontier(state.drop("src", "slot"), child), child, on_way | {child})
        return out

    start = spark.range(1).select(F.lit(None).cast("string").alias("src"), F.lit(None).cast("int").alias("slot"))
    columns = ["sid", "symbol", "members", "src", "slot"]
    seen = [store.put(keyed(start, vg.dtd.root).select(*columns))]
    fresh, symbols, edges, rounds = seen[0], [vg.dtd.root], [], 0
    while symbols:
        if rounds == max_rounds:
            raise DepthExceeded(f"states still grow after {max_rounds} rounds")
        rounds += 1
        further: set[str] = set()
        found = [x for symbol in symbols for x in expand(frontier(fresh, symbol), symbol, frozenset({symbol}))]
        if not found:
            break
        reached = store.put(reduce(DataFrame.unionAll, found).select(*columns))
        edges.append(reached.select("src", F.col("sid").alias("dst"), "slot"))
        known = reduce(DataFrame.unionAll, seen).select("sid")
        there = Observation()
        new = reached.dropDuplicates(["sid"]).join(known, "sid", "left_anti").select(*columns)
        fresh = store.put(new.observe(there, F.collect_set("symbol").alias("symbols")))
        seen.append(fresh)
        if len(seen) > 16:
            # Few large tables instead of many small ones, so that the plans stay short.
            seen, edges = [store.put(reduce(DataFrame.unionAll, seen))], [store.put(reduce(DataFrame.unionAll, edges))]
        # What only copies lead to was expanded with what it is a copy of.
        symbols = sorted(set(there.get["symbols"]) - (further - set(_by_query(vg))))
    none = spark.createDataFrame([], "src string, dst string, slot int")
    states = reduce(DataFrame.unionAll, seen).select("sid", "symbol", "members")
    return states, store.put(reduce(DataFrame.unionAll, edges).distinct()) if edges else none


def _by_query(vg: ViewGrammar) -> list[str]:
    """The symbols that some rule gives otherwise than as a copy in a sequence."""
    return [c for s in vg.dtd.productions for _, c, f in vg.edges(s) if not (isinstance(f, Copy) and isinstance(vg.rules[s], SeqRule))]


def _core(batches):
    """The edges that are left when those to states without successors are dropped again and again."""
    import numpy as np
    import pyarrow as pa

    rows = [b for b in batches if b.num_rows]
    if not rows:
        return
    t = pa.Table.from_batches(rows)
    names, at = np.unique(np.concatenate((t["src"].to_numpy(), t["dst"].to_numpy())).astype(str), return_inverse=True)
    src, dst = at[: len(t)], at[len(t) :]
    live = np.ones(len(t), bool)
    while True:
        out = np.bincount(src[live], minlength=len(names))
        drop = live & (out[dst] == 0)
        if not drop.any():
            break
        live &= ~drop
    yield from t.filter(pa.array(live)).combine_chunks().to_batches()


#: Edges of a state graph that one task may hold: about 150 bytes each.
EDGES_PER_TASK = 2_000_000


def cyclic_states(states: DataFrame, edges: DataFrame, store: Store | None = None) -> DataFrame:
    """The states from which the view doesn't end: what is left when states without successors are peeled off, until none is."""
    store = store or Store(states.sparkSession)
    left, n = store.counted(edges.select("src", "dst").distinct())
    if n <= EDGES_PER_TASK:
        left, n = store.put(left.coalesce(1).mapInArrow(_core, "src string, dst string")), 0
    while n:
        kept, m = store.counted(left.join(left.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst"))
        if m == n:
            break
        left, n = kept, m
    return states.join(left.select(F.col("src").alias("sid")).distinct(), "sid", "left_semi")


def terminates_on(vg: ViewGrammar, spark: SparkSession) -> bool:
    """Whether the view ends on the session's instance: polynomial in it, whatever the rules."""
    return cyclic_states(*shared_states(vg, spark)).isEmpty()


def unrolled(states: DataFrame, edges: DataFrame, max_depth: int = 100) -> DataFrame:
    """(symbol, n): how many nodes of each symbol the document has, from the shared states alone: weights pushed along the edges, no path built."""
    spark = states.sparkSession
    store = Store(spark)
    roots = states.join(edges.select(F.col("dst").alias("sid")).distinct(), "sid", "left_anti").select("sid", F.lit(1).cast("bigint").alias("n"))
    level, total = store.put(roots), []
    for _ in range(max_depth):
        total.append(level)
        level, n = store.counted(level.join(edges, level.sid == edges.src).groupBy(F.col("dst").alias("sid")).agg(F.sum("n").alias("n")))
        if not n:
            return reduce(DataFrame.unionAll, total).join(states, "sid").groupBy("symbol").agg(F.sum("n").cast("bigint").alias("n"))
    raise DepthExceeded(f"deeper than {max_depth} steps: the data may be cyclic")
