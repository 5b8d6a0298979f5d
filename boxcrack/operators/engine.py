"""The query-driven index over a leaf store: leaves are Parquet folders, a crack is one aggregate and one rewrite.

A query is routed through a tree over the leaf directory. Leaves inside it answer counts from the directory; regular leaves
that it partly meets are scanned; irregular ones are summarised by side codes (one shuffle of at most 3^d rows a leaf and
task), the cascade replays on the summary, and the pieces are written as new leaves of the next epoch and take the leaf's
place in the tree. The stochastic step draws its sample in the same summary and costs one further aggregate. Whatever the
number of objects, the driver holds the directory alone: leaves here are blocks of many objects (leaf_cap is a block's
size), and a tree of small leaves lives inside a block in the kernel.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from boxcrack.functions.predicates import mbb, meets, side_code
from boxcrack.operators.baselines import tiles
from boxcrack.plans import cascade, mask
from boxcrack.plans.tree import Node, Tree
from boxcrack.sources.datasets import AXES
from boxcrack.sources.leafstore import LeafStore

#: Leaves of the directory at most; beyond, merge blocks or raise leaf_cap.
MAX_LEAVES = 5_000_000
#: Rows of a summary, of moves and of queries that a crack handles at once; more leaves go in several batches.
SUMMARY_ROWS = 1_000_000
#: Queries of a replay at most.
MAX_QUERIES = 2_000_000


@dataclass
class Answer:
    n_hits: int
    inside: int
    scanned: int
    cracked: int
    pieces: int
    rewritten: int
    visited: int = 0  # nodes of the tree
    pruned: int = 0  # leaves whose files were not read


def _tree(leaves: list[dict], fan: int) -> Tree | None:
    """A packed tree over directory rows."""
    nodes = [Node(x["lo"], x["hi"], x, regular=x["regular"]) for x in leaves]
    internal = 0
    while len(nodes) > 1:
        groups = tiles(np.array([(x.lo + x.hi) / 2 for x in nodes]), fan)
        nodes = [Node(nodes[g[0]].lo, nodes[g[0]].hi, children=[nodes[i] for i in g]) for g in groups]
        internal += len(nodes)
    if not nodes:
        return None
    tree = Tree(nodes[0], fan)
    tree.internal = internal
    return tree


class CrackedBoxIndex:
    def __init__(self, store: LeafStore, leaves: list[dict], epoch: int, leaf_cap: int = 64, bounds: str = "lazy", pieces: str = "2d+1",
                 rewrite_budget: int | None = None, stochastic: bool = False, sample: int = 3, seed: int = 0, fan_max: int = 16):
        self.store, self.epoch = store, epoch
        self.leaf_cap, self.bounds, self.pieces, self.budget = leaf_cap, bounds, pieces, rewrite_budget
        self.stochastic, self.sample, self.seed, self.fan_max = stochastic, sample, seed, fan_max
        self.next = max((x["leaf"] for x in leaves), default=-1) + 1
        self.d, self.spark = store.d, store.spark
        self.tree = _tree(leaves, fan_max)
        self.n_leaves = len(leaves)

    @property
    def leaves(self) -> dict[int, dict]:
        return {} if self.tree is None else {n.rows["leaf"]: n.rows for n, _ in self.tree.walk() if n.is_leaf}

    @classmethod
    def create(cls, boxes: DataFrame, path: str, d: int, leaf_cap: int = 64, shards: int = 1, **settings) -> CrackedBoxIndex:
        """One irregular root leaf a shard over all objects.

        settings: bounds, pieces, stochastic, sample, seed, fan_max; rewrite_budget: objects that a query may rewrite at
        most; larger leaves are answered and left as they are.
        """
        store = LeafStore(boxes.sparkSession, path, d)
        if shards == 1:
            dealt, sizes = boxes.select(F.lit(0).cast("long").alias("leaf"), *store.columns), {0: boxes.count()}
        else:
            dealt = boxes.select(*store.columns).repartitionByRange(shards, "x0", "y0").withColumn("leaf", F.spark_partition_id().cast("long"))
            sizes = dict.fromkeys(range(shards), -(-boxes.count() // shards))
        store.write(dealt, 0, sizes)
        data = boxes.sparkSession.read.schema(T.StructType([*store.schema.fields, T.StructField("leaf", T.LongType())])).parquet(f"{store.path}/data/epoch=0")
        leaves = cls._leaf_rows(data, d, 0, leaf_cap)
        store.commit(leaves, 0)
        return cls(store, leaves, 0, leaf_cap, **settings)

    @staticmethod
    def _leaf_rows(data: DataFrame, d: int, epoch: int, leaf_cap: int) -> list[dict]:
        """Directory rows of stored root leaves, one a shard."""
        rows = data.groupBy("leaf").agg(F.count(F.lit(1)).alias("n"), *mbb(d)).collect()
        return [
            {"leaf": r["leaf"], "epoch": epoch, "n": r["n"], "regular": r["n"] <= leaf_cap, "tight": True, "lo": [r[f"{c}0"] for c in AXES[:d]], "hi": [r[f"{c}1"] for c in AXES[:d]]}
            for r in rows
        ]

    @classmethod
    def open(cls, spark: SparkSession, path: str, d: int, leaf_cap: int = 64, epoch: int | None = None, **settings) -> CrackedBoxIndex:
        """An index that was committed before, as of its latest epoch or an earlier one (for reading)."""
        store = LeafStore(spark, path, d)
        at = max(store.epochs()) if epoch is None else epoch
        leaves = [r.asDict() for r in store.directory(at).toLocalIterator()]
        return cls(store, leaves, at, leaf_cap, **settings)

    def insert(self, boxes: DataFrame) -> None:
        """New objects, as one more root leaf of the forest: the next queries crack it where they meet it."""
        new = boxes.select(F.lit(self.next).cast("long").alias("leaf"), *self.store.columns)
        n = new.count()
        if not n:
            return
        self.store.write(new, self.epoch + 1, {self.next: n})
        data = self.store.read([{"leaf": self.next, "epoch": self.epoch + 1}])
        (leaf,) = self._leaf_rows(data, self.d, self.epoch + 1, self.leaf_cap)
        self.store.commit([leaf], self.epoch + 1)
        self.epoch, self.next, self.n_leaves = self.epoch + 1, self.next + 1, self.n_leaves + 1
        if self.tree is None:
            self.tree = _tree([leaf], self.fan_max)
        else:
            self.tree.add_leaf(Node(leaf["lo"], leaf["hi"], leaf, regular=leaf["regular"]))

    def find(self, qlo, qhi) -> tuple[list[Node], list[Node], int]:
        """Leaves inside the query, those that it partly meets, and the nodes visited on the way down the tree."""
        if self.tree is None:
            return [], [], 0
        met, visited, whole = self.tree.find(np.asarray(qlo, float), np.asarray(qhi, float))
        return [x for x, w in zip(met, whole, strict=True) if w], [x for x, w in zip(met, whole, strict=True) if not w], visited

    def route(self, qlo, qhi) -> tuple[list[dict], list[dict]]:
        """Directory rows of the leaves inside the query, and of those that it partly meets."""
        inside, partly, _ = self.find(qlo, qhi)
        return [x.rows for x in inside], [x.rows for x in partly]

    def count(self, qlo, qhi) -> Answer:
        """Hits of one query; the leaves that it partly meets crack as a side effect."""
        qlo = [-math.inf if v is None or v != v else float(v) for v in qlo]
        qhi = [math.inf if v is None or v != v else float(v) for v in qhi]
        inside, partly, visited = self.find(qlo, qhi)
        out = Answer(sum(x.rows["n"] for x in inside), len(inside), 0, 0, 0, 0, visited, self.n_leaves - len(partly))
        regular, irregular = [x.rows for x in partly if x.regular], [x for x in partly if not x.regular]
        if regular:
            out.n_hits += self.store.read(regular).where(meets(qlo, qhi, self.d)).count()
            out.scanned = sum(x["n"] for x in regular)
        batch = max(1, SUMMARY_ROWS // 3**self.d)
        for k in range(0, len(irregular), batch):
            self._crack(irregular[k : k + batch], qlo, qhi, out)
        return out

    def hits(self, qlo, qhi) -> DataFrame:
        """The objects themselves; reads only the leaves that the query meets and cracks nothing."""
        inside, partly = self.route(qlo, qhi)
        if not inside + partly:
            return self.spark.createDataFrame([], self.store.schema)
        return self.store.read(inside + partly).where(meets(qlo, qhi, self.d)).select(*self.store.columns)

    def _crack(self, nodes: list[Node], qlo, qhi, out: Answer) -> None:
        d = self.d
        leaves = [x.rows for x in nodes]
        q = self.spark.createDataFrame(
            [(x["leaf"], *[float(v) for p in zip(qlo, qhi, strict=True) for v in p]) for x in leaves],
            "leaf bigint, " + ", ".join(f"{c}_lo double, {c}_hi double" for c in AXES[:d]),
        )
        found: dict[int, list] = {}
        sample = self.sample if self.stochastic else 0
        for r in mask.summarise(self.store.read(leaves), q, d, sample, self.seed + self.epoch).collect():  # SUMMARY_ROWS at most
            found.setdefault(r["leaf"], []).append(r)
        plans = {}
        for x in leaves:
            groups = mask.groups_of(found[x["leaf"]], d)
            out.n_hits += sum(g.n for g in groups if not any(g.sides))
            out.scanned += x["n"]
            if self.budget is not None and out.rewritten + x["n"] > self.budget:
                continue
            plans[x["leaf"]] = cascade.plan(groups, x["lo"], x["hi"], qlo, qhi, self.leaf_cap, self.bounds, self.pieces).pieces
            out.rewritten += x["n"] if self.stochastic or len(plans[x["leaf"]]) > 1 else 0
        coded = self.store.read([x for x in leaves if x["leaf"] in plans]).join(F.broadcast(q), "leaf").withColumn("side_code", side_code(d)) if plans else None
        extra = self._extra(plans, found, coded) if self.stochastic and plans else {}
        moves, brought, gone, placed = [], [], [], []
        code = lambda sides: sum(s * 3**i for i, s in enumerate(sides))
        for node in nodes:
            leaf = node.rows["leaf"]
            if leaf not in plans or len(plans[leaf]) + (leaf in extra) < 2:
                out.rewritten -= node.rows["n"] if self.stochastic and leaf in plans else 0
                continue
            made = []
            for k, p in enumerate(plans[leaf]):
                halves = extra[leaf][3] if leaf in extra and extra[leaf][0] == k else [(p.n, p.lo, p.hi, p.exact)]
                axis, at = extra[leaf][1:3] if len(halves) == 2 else (None, None)
                moves += [(leaf, code(sides), axis, at, self.next, self.next + 1) for sides in p.sides]
                for n, lo, hi, tight in halves:
                    made.append({"leaf": self.next, "epoch": self.epoch + 1, "n": n, "regular": n <= self.leaf_cap, "tight": tight, "lo": lo, "hi": hi})
                    self.next += 1
            out.cracked += 1
            gone.append(leaf)
            brought += made
            placed.append((node, made))
        if not gone:
            return
        out.pieces += len(brought)
        to = F.broadcast(self.spark.createDataFrame(moves, "leaf bigint, side_code int, axis int, at double, piece bigint, other bigint"))  # as many as summary rows
        first = F.col("at").isNull() | (self._corner() < F.col("at"))
        dealt = coded.join(to, ["leaf", "side_code"]).select(F.when(first, F.col("piece")).otherwise(F.col("other")).alias("leaf"), *self.store.columns)
        self.store.write(dealt, self.epoch + 1, {x["leaf"]: x["n"] for x in brought})
        if self.n_leaves + len(brought) - len(gone) > MAX_LEAVES:
            raise ValueError("the directory is full: merge blocks or raise leaf_cap")
        self.store.commit(brought, self.epoch + 1, gone)
        for node, made in placed:
            self.tree.replace_leaf(node, [Node(x["lo"], x["hi"], x, regular=x["regular"]) for x in made])
        self.epoch, self.n_leaves = self.epoch + 1, self.n_leaves + len(brought) - len(gone)

    def _corner(self):
        """The lower corner on the axis of a row's column axis."""
        return F.get(F.array(*[f"{c}0" for c in AXES[: self.d]]), F.col("axis"))

    def _extra(self, plans: dict, found: dict, coded: DataFrame) -> dict[int, tuple]:
        """For each leaf: the most populous of its pieces, an axis and a value, and the two halves, where both have objects.

        The value is the middle of the least-hashed few of the piece, which the summary drew by side code already.
        """
        cuts, rows = {}, []
        for leaf, pieces in plans.items():
            k = cascade.stochastic_target(pieces, self.leaf_cap)
            if k is None:
                continue
            held = {sum(s * 3**i for i, s in enumerate(sides)) for sides in pieces[k].sides}
            draws = zip(*[r["few"] for r in found[leaf] if r["side_code"] in held], strict=True)
            axis = cascade.longest(pieces[k].lo, pieces[k].hi)
            at = cascade.mediocre([min(d, key=lambda x: x["h"])["at"][axis] for d in draws])
            cuts[leaf] = (k, axis, at)
            rows += [(leaf, c, axis, at) for c in held]
        if not rows:
            return {}
        target = F.broadcast(self.spark.createDataFrame(rows, "leaf bigint, side_code int, axis int, at double"))  # as many as summary rows
        half = (self._corner() >= F.col("at")).alias("half")
        halves: dict[int, list] = {}
        for r in coded.join(target, ["leaf", "side_code"]).groupBy("leaf", half).agg(F.count(F.lit(1)).alias("n"), *mbb(self.d)).orderBy("leaf", "half").collect():  # two rows a leaf
            halves.setdefault(r["leaf"], []).append((r["n"], [r[f"{c}0"] for c in AXES[: self.d]], [r[f"{c}1"] for c in AXES[: self.d]], True))
        return {leaf: (*cuts[leaf], h) for leaf, h in halves.items() if len(h) == 2}

    def replay(self, queries: DataFrame) -> list[tuple[int, Answer]]:
        """All queries of a (stated) workload in the order of qid, a few jobs each."""
        if queries.limit(MAX_QUERIES + 1).count() > MAX_QUERIES:
            raise ValueError(f"a workload has at most {MAX_QUERIES} queries; replay it in parts")
        rows = queries.orderBy("qid").toLocalIterator()
        return [(r["qid"], self.count([r[f"{c}_lo"] for c in AXES[: self.d]], [r[f"{c}_hi"] for c in AXES[: self.d]])) for r in rows]

    def build(self, queries: DataFrame) -> CrackedBoxIndex:
        """Run a light workload for nothing but the tree that it leaves behind."""
        self.replay(queries)
        return self

    def converged(self) -> bool:
        return all(x["regular"] for x in self.leaves.values())

    def counts(self) -> dict[str, int]:
        """Regular and irregular leaves, internal nodes and height of the tree over the directory."""
        return {"regular": 0, "irregular": 0, "internal": 0, "height": 0} if self.tree is None else self.tree.counts()

    def directory(self) -> DataFrame:
        return self.store.directory(self.epoch)

    def bounds_hold(self) -> bool:
        """Every leaf's box holds its objects, and counts agree (reads everything; for tests)."""
        leaves = self.leaves
        rows = self.store.read(list(leaves.values())).groupBy("leaf").agg(F.count(F.lit(1)).alias("n"), *mbb(self.d)).collect()
        return len(rows) == len(leaves) and all(
            r["n"] == leaves[r["leaf"]]["n"]
            and all(np.array([r[f"{c}0"] for c in AXES[: self.d]]) >= np.array(leaves[r["leaf"]]["lo"]))
            and all(np.array([r[f"{c}1"] for c in AXES[: self.d]]) <= np.array(leaves[r["leaf"]]["hi"]))
            for r in rows
        )
