"""Growth of a tree, level by level, by one of several ways to read the data.

rescan      scans the base for all new nodes of a level; several scans where their count groups exceed the buffer
rewrite     writes each level's families and reads those instead of the base
switchover  rescans while the estimated count groups fit the buffer, then writes families and goes on below them
prefill     as switchover; while writing, the count groups of a well-chosen part of the new nodes are filled
vertical    as prefill with predictors whose tables are too large counted one group at a time from a narrow copy; a table that alone
            exceeds the buffer is counted in value ranges that fit (gini over ordered predictors)
sharded     as rescan with tables spread over value ranges, for tables that do not fit one task
auto        prefill, vertical or sharded, by the root's table sizes
"""

from __future__ import annotations

import math
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from ..ledger import Ledger
from ..operators import sizes as sz
from ..operators.counts import count_groups
from ..shipping import ship
from ..schema import RecordSchema, encode
from ..sources.tables import Scratch, write_partitions, write_spill
from ..split.base import Candidate, SplitMethod
from ..split.impurity import Gini
from ..tree import Node, NodeState, Tree, route
from .blocks import block_rows, divide_blocks, search_blocks, write_blocks
from .local import StopRule, decide, grow_families
from .search import search, search_ranges

#: Values (rows times predictors) that one task can hold, coded, beside another one: larger families are grown on level by level.
WORKER_VALUES = 20_000_000

#: Rows of a block where families are kept as blocks.
FAMILY_ROWS = 1 << 20

STRATEGIES = ("rescan", "rewrite", "switchover", "prefill", "vertical", "sharded")


class BufferTooSmall(ValueError):
    """The root's count group exceeds the buffer of a strategy that needs it whole."""


@dataclass
class GrowResult:
    tree: Tree
    ledger: Ledger


@dataclass
class Part:
    """A stored family that is worked on as a tree of its own."""

    top: int
    rows: int
    frontier: list[Node] = field(default_factory=list)
    ready: list[Node] = field(default_factory=list)  # nodes whose criterion came with the write


@dataclass
class Stored:
    """Coded blocks of the tops' families, from which nodes below them are counted."""

    blocks: DataFrame
    tops: list[int]


class Growth:
    def __init__(self, train: DataFrame, schema: RecordSchema, method: SplitMethod, stop: StopRule, buffer: int | None, scratch: str | None, strategy: str, plan: str, how: str | None, spill: str, large: tuple[str, ...] | None, write_scope: str, cache: bool, coded: bool = False):
        self.spark, self.method, self.stop, self.buffer = train.sparkSession, method, stop, buffer
        ship(self.spark)
        self.base, classes = encode(train, schema)
        if cache:
            self.base = self.base.persist()
        self.attributes, self.plan, self.how, self.spill, self.write_scope, self.strategy = schema.attributes, plan, how, spill, write_scope, strategy
        self.scratch = Scratch(self.spark, scratch)
        self.blocks = write_blocks(self.base, self.attributes, self.scratch, most=FAMILY_ROWS if strategy == "vertical" else None) if coded else None  # what is scanned instead of the base
        self.tree = Tree(self.attributes, classes)
        self.J = max(1, len(classes))
        self.sizes: dict[int, dict[int, int]] = {}  # exact or estimated entries by node and predictor
        self.ledger = Ledger(strategy, 8 * (len(self.attributes) + 1))
        self.large_names = large
        self.large: list[list[int]] = []
        self.ranged: dict[int, list[tuple[float, int]]] = {}  # value ranges (upper bound, entries) of tables that alone exceed the buffer
        self.total = 0

    # -- one pass ---------------------------------------------------------------------------------------------

    def counted(self, rows: DataFrame | Stored, nodes: list[Node], attributes) -> dict[int, list[Candidate]]:
        known = [v for n in nodes for v in self.sizes.get(n.node_id, {}).values()]
        if isinstance(rows, Stored):
            return search_blocks(rows.blocks, self.tree, [n.node_id for n in nodes], tuple(attributes), self.J, self.method, max(known) if known else None, rows.tops)
        counts = count_groups(rows, attributes, self.J, self.plan)
        return search(counts, tuple(attributes), self.J, self.method, self.how, len(nodes), max(known) if known else None)

    def scanned(self, nodes: list[Node]) -> DataFrame | Stored:
        """The base's rows of the nodes, with node_id."""
        if self.blocks is not None:
            return Stored(self.blocks, [0])
        return route(self.base, self.tree).where(F.col("node_id").isin([n.node_id for n in nodes]))

    def below(self, stored: DataFrame, tops: list[int], nodes: list[Node]) -> DataFrame | Stored:
        """The rows of the tops' stored families, sent down to the nodes."""
        source = stored.where(F.col("node_id").isin(tops))
        if self.blocks is not None:
            return Stored(source, tops)
        return route(source, self.tree, tops).where(F.col("node_id").isin([n.node_id for n in nodes]))

    def fill(self, rows: DataFrame | Stored, nodes: list[Node], level: int, read: int, charge: bool = True) -> dict[int, list[Candidate]]:
        """Candidates of the nodes from rows that carry node_id; large predictors from a narrow copy, group by group."""
        began = time.perf_counter()
        for n in nodes:
            self.tree.transition(n, NodeState.FILL if n.state is not NodeState.FILL_WRITE else NodeState.FILL_WRITE)
        apart = self.apart
        small = [a for a in self.attributes if a.position not in apart]
        found = self.counted(rows, nodes, small) if small else {}
        entries = sum(c.entries for cs in found.values() for c in cs)
        if charge:
            self.ledger.add("fill", level, read, 0, entries, time.perf_counter() - began)
        if apart:
            own = sum(n.rows for n in nodes)
            names = [a.column for a in self.attributes if a.position in apart]
            narrow = rows if isinstance(rows, Stored) else rows.select("node_id", *names, "cls")
            if self.spill == "materialize":
                began = time.perf_counter()
                narrow = write_spill(rows, self.scratch, names)
                self.ledger.add("spill", level, 0, own, 0, time.perf_counter() - began, 8 * (len(names) + 1))
            for group in self.large:
                began = time.perf_counter()
                more = self.counted(narrow, nodes, [a for a in self.attributes if a.position in group])
                for k, cs in more.items():
                    found.setdefault(k, []).extend(cs)
                self.ledger.add("spill", level, own, 0, sum(c.entries for cs in more.values() for c in cs), time.perf_counter() - began, 8 * (len(group) + 1))
            for a in self.attributes:
                if a.position in self.ranged:
                    began = time.perf_counter()
                    own_rows = block_rows(rows.blocks, self.tree, [n.node_id for n in nodes], (a,), rows.tops) if isinstance(rows, Stored) else narrow
                    more, held = search_ranges(own_rows, a, [hi for hi, _ in self.ranged[a.position][:-1]], self.J)
                    for k, c in more.items():
                        found.setdefault(k, []).append(c)
                    for entries in held:
                        self.ledger.add("spill", level, own, 0, entries, (time.perf_counter() - began) / len(held), 16)
            for cs in found.values():
                cs.sort(key=lambda c: c.attr)
        return found

    def settle(self, nodes: list[Node], found: dict[int, list[Candidate]]) -> list[Node]:
        """Decide the nodes; the new ones that may be split, with size estimates."""
        out = []
        for n in nodes:
            cs = found.get(n.node_id, [])
            if not n.totals and cs:
                n.totals = list(cs[0].totals)
            exact = {c.attr: c.entries for c in cs}
            self.sizes[n.node_id] = exact
            live = decide(self.tree, n, cs, self.method, self.stop)
            if n.children and live:
                best = next(c for c in cs if c.attr == n.criterion.attr)
                for kid, est in zip(n.children, sz.estimate_child_sizes(exact, best.attr, best.child_values)):
                    self.sizes[kid] = est
            out.extend(live)
        return self.finish_small(out)

    def finish_small(self, nodes: list[Node]) -> list[Node]:
        small = [n for n in nodes if n.rows <= min(self.stop.local_rows, WORKER_VALUES // len(self.attributes))]
        self.pending.extend(small)
        return [n for n in nodes if n not in small]

    def finish_local(self) -> None:
        """Small families, each to one worker that finishes its subtree with the same method."""
        if not self.pending:
            return
        began = time.perf_counter()
        depths = {n.node_id: n.depth for n in self.pending}
        if self.blocks is not None:
            routed = block_rows(self.blocks, self.tree, list(depths), self.attributes)
        else:
            wanted = self.spark.createDataFrame([(k,) for k in depths], "node_id bigint")
            routed = route(self.base, self.tree).join(F.broadcast(wanted), "node_id", "left_semi")  # a row for each open leaf of the driver's tree
        for k, tree in sorted(grow_families(routed, "node_id", self.attributes, self.J, self.method, self.stop, depths).items()):
            self.tree.graft(self.tree.nodes[k], tree)
        self.ledger.add("fill", max(depths.values()), self.total, 0, 0, time.perf_counter() - began)
        self.pending = []

    # -- strategies -------------------------------------------------------------------------------------------

    @property
    def apart(self) -> set[int]:
        """Predictors counted apart from the others."""
        return {a for g in self.large for a in g} | set(self.ranged)

    def entries(self, node: Node) -> int:
        """Estimated entries that must be held for a node: large predictors apart count by the largest of their groups or ranges."""
        own, apart = self.sizes.get(node.node_id, {}), self.apart
        ranges = max((min(own.get(a, 0), n) for a, parts in self.ranged.items() for _, n in parts), default=0)
        return max(sum(v for a, v in own.items() if a not in apart), max((sum(own.get(a, 0) for a in g) for g in self.large), default=0), ranges)

    def start(self) -> list[Node]:
        """Fill and decide the root; large predictors are set apart by the root's exact sizes."""
        self.pending: list[Node] = []
        root = self.tree.root
        rows = self.base.withColumn("node_id", F.lit(0).cast("bigint"))
        if self.strategy == "vertical":
            if self.large_names is not None:
                apart = [a.position for a in self.attributes if a.name in self.large_names]
                self.large = [[a] for a in apart]
            elif self.buffer is not None:
                sizes = self.sizes[0] = root_sizes(rows, self.attributes)
                if isinstance(self.method, Gini):
                    self.ranged = {a.position: sz.value_ranges(rows, a.column, self.buffer, MARGIN) for a in self.attributes if a.ordered and sizes.get(a.position, 0) > self.buffer}
                self.large = sz.split_vertical({a: n for a, n in sizes.items() if a not in self.ranged}, self.buffer)[1]
        found = self.fill(rows if self.blocks is None else Stored(self.blocks, [0]), [root], 0, 0, charge=False)
        self.total = sum(found[0][0].totals) if found.get(0) else 0
        held = sum(c.entries for c in found.get(0, []) if c.attr not in self.apart)
        self.ledger.add("fill", 0, self.total, 0, held)
        if self.buffer is not None and self.strategy in ("rewrite", "rescan", "switchover", "prefill") and held > self.buffer:
            raise BufferTooSmall(f"the root's count group has {held} entries, the buffer {self.buffer}: use vertical or sharded")
        return self.settle([root], found)

    def packed(self, frontier: list[Node]) -> list[list[Node]]:
        """The nodes in groups whose count groups fit the buffer together."""
        if self.buffer is None or self.strategy == "sharded":
            return [frontier]
        groups = sz.pack_nodes({n.node_id: self.entries(n) for n in frontier}, self.buffer)
        return [[self.tree.nodes[k] for k in sorted(g)] for g in groups]

    def rescan(self) -> None:
        frontier = self.start()
        while frontier:
            level = frontier[0].depth
            after = []
            for nodes in self.packed(frontier):
                rows = self.scanned(nodes)
                after.extend(self.settle_later(nodes, self.fill(rows, nodes, level, self.total)))
            frontier = [k for step in after for k in step()]
        self.finish_local()

    def settle_later(self, nodes: list[Node], found: dict[int, list[Candidate]]):
        """Decisions wait until the level's scans are done, so that all of them route by the same tree."""
        return [lambda n=n: self.settle([n], {n.node_id: found.get(n.node_id, [])}) for n in nodes]

    def rewrite(self) -> None:
        frontier = self.start()
        stored, tops = self.base.withColumn("node_id", F.lit(0).cast("bigint")), [0]
        held = self.total
        while frontier:
            level = frontier[0].depth
            stored = self.partition(stored, tops, frontier, level, held)
            tops, held = [n.node_id for n in frontier], sum(n.rows for n in frontier)
            after = []
            for nodes in self.packed(frontier):
                rows = stored if len(nodes) == len(frontier) else stored.where(F.col("node_id").isin([n.node_id for n in nodes]))
                after.extend(self.settle(nodes, self.fill(rows, nodes, level, sum(n.rows for n in nodes))))
            frontier = after
        self.finish_local()

    def rewrite_depth_first(self) -> None:
        """The same, one family at a time: many small jobs, for comparison only."""

        def down(stored: DataFrame, top: int, rows: int, kids: list[Node]) -> None:
            out = self.partition(stored, [top], kids, kids[0].depth, rows)
            for k in kids:
                own = out.where(F.col("node_id") == k.node_id)
                if more := self.settle([k], self.fill(own, [k], k.depth, k.rows)):
                    down(own, k.node_id, k.rows, more)

        if first := self.start():
            down(self.base.withColumn("node_id", F.lit(0).cast("bigint")), 0, self.total, first)
        self.finish_local()

    def partition(self, stored: DataFrame, tops: list[int] | None, keep: list[Node], level: int, read: int, state: NodeState = NodeState.WRITE) -> DataFrame:
        """Send stored rows one or more levels down (unless that is done: no tops) and write those of the nodes to keep."""
        began = time.perf_counter()
        for n in keep:
            if n.state is NodeState.UNDECIDED:
                self.tree.transition(n, state)
        routed = stored if tops is None else self.divided(stored, tops, keep)
        out = write_partitions(routed, self.scratch, f"level{level}") if self.blocks is None else self.scratch.write(routed, f"level{level}", per_group=1)
        self.ledger.add("partition", level, read, sum(n.rows for n in keep), 0, time.perf_counter() - began)
        return out

    def divided(self, stored: DataFrame, tops: list[int], keep: list[Node]) -> DataFrame:
        """The nodes' families from the stored ones, to be stored in turn."""
        if self.blocks is not None:
            return divide_blocks(stored, self.tree, [n.node_id for n in keep], self.attributes, tops)
        return route(stored, self.tree, tops).where(F.col("node_id").isin([n.node_id for n in keep]))

    def hybrid(self, fill_while_writing: bool) -> None:
        buffer = self.buffer if self.buffer is not None else 1 << 62
        first = self.start()
        stored = self.base.withColumn("node_id", F.lit(0).cast("bigint")) if self.blocks is None else self.blocks
        parts = [Part(0, self.total, first)] if first else []
        while parts:
            over = [p for p in parts if sum(self.entries(n) for n in p.frontier) > buffer and not self.single(p)]
            fit = [p for p in parts if p not in over]
            if fit:
                for some in self.packed_parts(fit, buffer):
                    nodes = [n for p in some for n in p.frontier]
                    tops = [p.top for p in some]
                    found = self.fill(self.below(stored, tops, nodes), nodes, nodes[0].depth, sum(p.rows for p in some))
                    for p in some:
                        p.frontier = self.settle(p.frontier, found)
                parts = [p for p in parts if p.frontier]
                continue
            above = stored
            parts, stored = self.next_generation(above, over, buffer, fill_while_writing)
            if self.blocks is not None and above is not self.blocks:
                self.scratch.drop(above)  # every family that is still worked on was written anew
        self.finish_local()

    def packed_parts(self, parts: list[Part], buffer: int) -> list[list[Part]]:
        """Parts in groups whose count groups fit the buffer together; each group is one pass over its stored families."""
        by_top = {p.top: p for p in parts}
        groups = sz.pack_nodes({p.top: sum(self.entries(n) for n in p.frontier) for p in parts}, buffer)
        return [[by_top[k] for k in sorted(g)] for g in groups]

    @staticmethod
    def single(p: Part) -> bool:
        """Only the part's own top is to be filled: it must be, whatever its estimate."""
        return len(p.frontier) == 1 and p.frontier[0].node_id == p.top

    def next_generation(self, stored: DataFrame, over: list[Part], buffer: int, fill_while_writing: bool) -> tuple[list[Part], DataFrame]:
        chosen: list[Node] = []
        for p in over:
            if fill_while_writing:
                picked = sz.choose_prefill([(n.node_id, n.rows, self.entries(n)) for n in p.frontier], buffer)
                chosen.extend(n for n in p.frontier if n.node_id in picked)
        nodes = [n for p in over for n in p.frontier]
        level = nodes[0].depth
        for n in chosen:
            self.tree.transition(n, NodeState.FILL_WRITE)
        tops = [p.top for p in over]
        source = stored.where(F.col("node_id").isin(tops))
        read = sum(p.rows for p in over)
        if self.write_scope == "unfilled" and chosen:
            # only families whose counts are not filled are written now; the filled ones are read from above once more
            routed = route(source, self.tree, tops)
            found = self.fill(routed.where(F.col("node_id").isin([n.node_id for n in chosen])), chosen, level, 0)
            kids = self.settle(chosen, found)
            keep = [n for n in nodes if n not in chosen] + kids
            out = self.partition(source, tops, keep, level, read)
            self.ledger.saved_rows += sum(n.rows for n in chosen)
            return [Part(n.node_id, n.rows, [n]) for n in keep], out
        if not chosen:
            return [Part(n.node_id, n.rows, [n]) for n in nodes], self.partition(source, tops, nodes, level, read)
        # one pass: the rows sent down are held on the executors, counted for the chosen nodes and written for all
        held = self.divided(source, tops, nodes).persist(StorageLevel.MEMORY_AND_DISK)
        try:
            ids = [n.node_id for n in chosen]
            own = held.where(F.col("node_id").isin(ids))
            found = self.fill(own if self.blocks is None else Stored(own, ids), chosen, level, 0)
            out = self.partition(held, None, nodes, level, read)
        finally:
            held.unpersist()
        self.ledger.saved_rows += sum(n.rows for n in chosen)
        parts = [Part(n.node_id, n.rows, [n]) for n in nodes if n not in chosen]
        for n in chosen:
            if kids := self.settle([n], found):
                parts.append(Part(n.node_id, n.rows, kids))
        return parts, out


#: Distinct counts are estimated to 2 %; sizes are taken so much larger, so that what is planned by them fits.
MARGIN = 1.08


def root_sizes(rows: DataFrame, attributes) -> dict[int, int]:
    """Entries of the root's tables by predictor, from one aggregate that holds no table."""
    return {r["attr"]: math.ceil(MARGIN * r["entries"]) for r in sz.distinct_estimates(rows, attributes).collect() if r["entries"]}


def grow_tree(
    train: DataFrame,
    schema: RecordSchema,
    method: SplitMethod | None = None,
    strategy: str = "prefill",
    stop: StopRule | None = None,
    buffer_entries: int | None = None,
    scratch: str | None = None,
    plan: str = "stack",
    search_by: str | None = None,
    spill: str = "prune",
    large: tuple[str, ...] | None = None,
    write_scope: str = "all",
    order: str = "level",
    cache: bool = False,
    keep_scratch: bool = False,
    coded: bool = False,
) -> GrowResult:
    """Grow a classification tree.

    buffer_entries: count-table entries to be held at once (None: no limit). spill: 'prune' reads the large predictors'
    columns from the stored families, 'materialize' writes a narrow copy first. write_scope 'unfilled' leaves the
    families out of the write whose counts are filled along with it. large: predictors to count apart under
    'vertical', else they are chosen. coded: the base is written once as coded blocks, and every scan reads those (for strategies that write no families:
    'rescan', and 'switchover' and 'prefill' without a buffer, which are the same then); 'vertical' (spill 'prune', write_scope 'all') keeps its families as
    coded blocks too. order 'depth_first' lets 'rewrite' take one family after the other. cache: keep the encoded base in executor storage.
    """
    method, stop = method or Gini(), stop or StopRule()
    if strategy == "auto":
        rows = encode(train, schema)[0].withColumn("node_id", F.lit(0).cast("bigint"))
        entries = root_sizes(rows, schema.attributes)
        strategy = sz.choose_strategy(entries, buffer_entries) if entries else "prefill"
    if strategy not in STRATEGIES:
        raise ValueError(f"no such strategy: {strategy}")
    if strategy == "sharded" and search_by is None and isinstance(method, Gini):
        search_by = "sharded"
    scans = strategy == "rescan" or strategy in ("switchover", "prefill") and buffer_entries is None
    families = strategy == "vertical" and spill == "prune" and write_scope == "all"
    if coded and not ((scans or families) and plan == "stack" and search_by is None):
        raise ValueError("coded blocks serve strategies that only scan the base, and vertical by column pruning")
    g = Growth(train, schema, method, stop, buffer_entries, scratch, strategy, plan, search_by, spill, large, write_scope, cache, coded)
    try:
        if strategy in ("rescan", "sharded") or coded and scans:
            g.rescan()
        elif strategy == "rewrite":
            g.rewrite_depth_first() if order == "depth_first" else g.rewrite()
        else:
            g.hybrid(strategy in ("prefill", "vertical"))
    finally:
        if cache:
            g.base.unpersist()
        if not keep_scratch:
            g.scratch.clear()
    g.ledger.close()
    return GrowResult(g.tree, g.ledger)
