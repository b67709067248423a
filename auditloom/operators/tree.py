"""Level-wise induction of one decision tree per attribute, from counts only.

All trees grow together: equal encoded records are counted once, and each level takes one aggregate of (tree, node,
attribute, value, class) weights over what is left and brings back the chosen splits with their cells. Rows are routed by an expression that
is compiled from the trees so far, so nothing is stored per row and lineage doesn't grow.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.bounds import Bounds, error_conf, exp_error_conf, min_inst, pess_error


@dataclass
class Node:
    id: int
    counts: dict = field(default_factory=dict)
    attr: str | None = None
    threshold: float | None = None
    children: dict = field(default_factory=dict)  # value, or "le" and "gt", -> Node
    open: bool = True

    @property
    def n(self) -> float:
        return sum(self.counts.values())

    @property
    def predicted(self):
        return max(sorted(self.counts), key=lambda c: self.counts[c]) if self.counts else None

    def leaves(self, path: tuple = ()):
        if self.attr is None:
            yield path, self
        for value, child in sorted(self.children.items()):
            yield from child.leaves((*path, (self.attr, self.threshold, value)))

    def collapse(self) -> None:
        self.attr, self.threshold, self.children, self.open = None, None, {}, False


@dataclass(frozen=True)
class Params:
    """``prune``: none, min_inst, pessimistic or expected_conf. ``floor``: error confidences below it count as nothing.

    ``mode`` of expected_conf: 'lookahead' keeps a split only if its children as leaves beat the node by more than
    ``min_better``; 'settle' grows on and collapses splits when all their descendants are closed.
    """

    min_conf: float = 0.8
    bounds: Bounds = Bounds()
    criterion: str = "gain_ratio"
    prune: str = "expected_conf"
    floor: float = 0.0
    max_depth: int = 3
    bins: int = 8
    missing: str = "distribute"
    useful: str = "potential"
    min_weight: float = 1e-3
    mode: str = "lookahead"
    min_better: float = 1e-3


@dataclass
class StructureModel:
    """Trees by class attribute, the edges of ordered attributes and the parameters they were grown with."""

    trees: dict
    edges: dict
    params: Params
    bases: dict
    passes: int = 0

    def to_json(self) -> str:
        def plain(n: Node):
            return {"id": n.id, "counts": sorted(n.counts.items()), "attr": n.attr, "threshold": n.threshold, "children": [[k, plain(v)] for k, v in sorted(n.children.items())]}

        return json.dumps({"trees": {c: plain(t) for c, t in self.trees.items()}, "edges": self.edges, "bases": self.bases})

    def to_rows(self) -> list[tuple]:
        """One row a node: (tree, node, parent, branch, attr, threshold, counts as pairs of class and weight)."""
        out = []

        def walk(cls: str, n: Node, parent: int | None, branch: str | None) -> None:
            out.append((cls, n.id, parent, branch, n.attr, n.threshold, sorted(n.counts.items())))
            for value, child in sorted(n.children.items()):
                walk(cls, child, n.id, value)

        for cls, root in self.trees.items():
            walk(cls, root, None, None)
        return out

    @classmethod
    def from_rows(cls, rows, edges: dict, params: Params = Params(), bases: dict | None = None) -> StructureModel:
        """The model of ``to_rows``, in any order."""
        nodes = {(r[0], r[1]): Node(r[1], {k: w for k, w in r[6]}, r[4], r[5], {}, False) for r in rows}
        for tree, node, parent, branch, *_ in rows:
            if parent is not None:
                nodes[tree, parent].children[branch] = nodes[tree, node]
        return cls({r[0]: nodes[r[0], r[1]] for r in rows if r[2] is None}, edges, params, bases or {r[0]: [] for r in rows})

    @classmethod
    def from_json(cls, text: str, params: Params = Params()) -> StructureModel:
        def build(x) -> Node:
            return Node(x["id"], dict(x["counts"]), x["attr"], x["threshold"], {k: build(v) for k, v in x["children"]}, False)

        x = json.loads(text)
        return cls({c: build(t) for c, t in x["trees"].items()}, x["edges"], params, x["bases"])


def encoded(df: DataFrame, nominal: list[str], edges: dict[str, list[float]]) -> DataFrame:
    """Nominal attributes as strings; ordered ones as the number of edges below them."""
    from ..sources import number

    cols = [F.col(a).cast("string").alias(a) for a in nominal]
    for a, cuts in edges.items():
        value = number(a, df.schema[a].dataType)
        code = sum((F.when(value > c, 1).otherwise(0) for c in cuts), F.lit(0))
        cols.append(F.when(value.isNotNull(), code).cast("string").alias(a))
    return df.select(*[c for c in df.columns if c not in nominal and c not in edges], *cols)


def _text(value) -> str:
    return "'" + str(value).replace("\\", "\\\\").replace("'", "\\'") + "'"


def branch_test(n: Node, value) -> str:
    """SQL: a record takes this branch of a split."""
    if n.threshold is None:
        return f"`{n.attr}` = {_text(value)}"
    return f"CAST(`{n.attr}` AS INT) {'<=' if value == 'le' else '>'} {int(n.threshold)}"


def routes(node: Node, params: Params) -> str:
    """SQL of array<struct<node,w>>: where a record ends; with a null at a split it is spread over the branches.

    One text per tree: building it costs no calls into the JVM.
    """

    def end(n: Node, w: float) -> str:
        return f"array(named_struct('node', {n.id}, 'w', {w!r}D))"

    def paths(n: Node, w: float) -> str:
        if n.attr is None or w < params.min_weight:
            return end(n, w)
        children = sorted(n.children.items())
        total = sum(c.n for _, c in children) or 1.0
        if params.missing == "distribute":
            spread = "concat(" + ", ".join(paths(c, w * c.n / total) for _, c in children) + ")"
        else:
            spread = paths(max((c for _, c in children), key=lambda c: c.n), w)
        tests = " ".join(f"WHEN {branch_test(n, v)} THEN {paths(c, w)}" for v, c in children)
        return f"CASE WHEN `{n.attr}` IS NULL THEN {spread} {tests} ELSE {end(n, w)} END"

    return paths(node, 1.0)


def _cells(table: DataFrame, trees: dict[str, Node], bases: dict[str, list[str]], params: Params) -> DataFrame:
    """Rows (tree, node, attr, value, class, w) of all open nodes."""
    def item(cls: str, root: Node, open_ids: list[int]) -> str:
        pairs = "array(" + ", ".join(f"named_struct('attr', {_text(b)}, 'value', `{b}`)" for b in bases[cls]) + ")"
        at = f"filter({routes(root, params)}, r -> r.node IN ({', '.join(map(str, open_ids))}))"
        seen = f"transform({at}, r -> named_struct('tree', {_text(cls)}, 'node', r.node, 'w', r.w * `{WEIGHT}`, 'class', `{cls}`, 'pairs', {pairs}))"
        return f"CASE WHEN `{cls}` IS NOT NULL THEN {seen} ELSE array() END"

    open_ids = {cls: [n.id for _, n in root.leaves() if n.open] for cls, root in trees.items()}
    items = [item(cls, root, open_ids[cls]) for cls, root in trees.items() if open_ids[cls]]
    rows = table.select(F.expr("explode(concat(" + ", ".join(items) + ")) AS x"))
    return rows.select("x.tree", "x.node", "x.class", "x.w", F.explode("x.pairs").alias("p")).select("tree", "node", F.col("p.attr").alias("attr"), F.col("p.value").alias("value"), "class", "w").groupBy("tree", "node", "attr", "value", "class").agg(F.sum("w").alias("w"))


def _candidates(cells: DataFrame, ordered: list[str]) -> DataFrame:
    """Rows (tree, node, attr, threshold, branch, class, w): multiway branches of nominal, two of ordered attributes."""
    known = cells.where("value is not null")
    nominal = known.where(~F.col("attr").isin(ordered)).select("tree", "node", "attr", F.lit(None).cast("int").alias("threshold"), F.col("value").alias("branch"), "class", "w") if ordered else known.select("tree", "node", "attr", F.lit(None).cast("int").alias("threshold"), F.col("value").alias("branch"), "class", "w")
    if not ordered:
        return nominal
    num = known.where(F.col("attr").isin(ordered)).withColumn("code", F.col("value").cast("int"))
    cuts = num.select("tree", "node", "attr", F.col("code").alias("threshold")).distinct()
    binary = num.join(cuts, ["tree", "node", "attr"]).select("tree", "node", "attr", "threshold", F.when(F.col("code") <= F.col("threshold"), "le").otherwise("gt").alias("branch"), "class", "w")
    return nominal.unionByName(binary.groupBy("tree", "node", "attr", "threshold", "branch", "class").agg(F.sum("w").alias("w")))


def _best(cand: DataFrame, params: Params, least: float) -> DataFrame:
    """Cells of the chosen split of every node."""
    by = ["tree", "node", "attr", "threshold"]
    key = F.coalesce(F.col("threshold"), F.lit(-1))
    c = cand.withColumn("k", key)
    split, branch = W.partitionBy("tree", "node", "attr", "k"), W.partitionBy("tree", "node", "attr", "k", "branch")
    c = c.withColumn("total", F.sum("w").over(split)).withColumn("size", F.sum("w").over(branch)).withColumn("of_class", F.sum("w").over(W.partitionBy("tree", "node", "attr", "k", "class")))
    plogp = lambda a, b: f"CASE WHEN {a} > 0 THEN {a} / total * log2({a} / {b}) ELSE 0 END"
    branches = c.select(*by, "k", "branch", "size", "total").distinct().groupBy("tree", "node", "attr", "k").agg(F.expr("-sum(size / total * log2(size / total))").alias("si"), F.count("*").alias("kinds"))
    classes = c.select("tree", "node", "attr", "k", "class", "of_class", "total").distinct().groupBy("tree", "node", "attr", "k").agg(F.expr("-sum(of_class / total * log2(of_class / total))").alias("hc"))
    inner = c.groupBy("tree", "node", "attr", "k").agg(F.expr(f"-sum({plogp('w', 'size')})").alias("rest"), F.max("w").alias("best"))
    m = inner.join(branches, ["tree", "node", "attr", "k"]).join(classes, ["tree", "node", "attr", "k"])
    gain = F.col("hc") - F.col("rest")
    value = gain if params.criterion == "gain" else gain / F.col("si")
    m = m.where((F.col("kinds") > 1) & (F.col("best") >= least) & (gain > 1e-9)).withColumn("m", F.round(value, 9))
    m = m.withColumn("place", F.row_number().over(W.partitionBy("tree", "node").orderBy(F.desc("m"), "attr", "k"))).where("place = 1").select("tree", "node", "attr", "k")
    return c.join(m, ["tree", "node", "attr", "k"]).select("tree", "node", "attr", "threshold", "branch", "class", "w")


def subtree_value(node: Node, params: Params) -> float:
    """Expected error confidence of a subtree: its leaves' values weighted by their shares."""
    if node.attr is None:
        return exp_error_conf(node.counts, params.bounds, params.floor)
    total = sum(c.n for c in node.children.values()) or 1.0
    return sum(c.n / total * subtree_value(c, params) for c in node.children.values())


def _pess(node: Node) -> float:
    if node.attr is None:
        return pess_error(node.counts)
    total = sum(c.n for c in node.children.values()) or 1.0
    return sum(c.n / total * _pess(c) for c in node.children.values())


def settle(node: Node, params: Params) -> None:
    """Bottom-up: a split whose descendants are all closed is kept only if it is worth at least its own leaf."""
    for child in node.children.values():
        settle(child, params)
    if node.attr is None or any(leaf.open for _, leaf in node.leaves()):
        return
    if params.prune == "expected_conf" and params.mode == "settle" and exp_error_conf(node.counts, params.bounds, params.floor) > subtree_value(node, params):
        node.collapse()
    if params.prune == "pessimistic" and pess_error(node.counts) <= _pess(node):
        node.collapse()


#: Columns of a model kept as a table.
MODEL_ROWS = "tree string, node int, parent int, branch string, attr string, threshold double, counts array<struct<class:string,w:double>>"


def model_table(spark, model: StructureModel) -> DataFrame:
    """A model as a table that SQL can read and any writer keeps: one row a node."""
    return spark.createDataFrame([(*r[:5], None if r[5] is None else float(r[5]), [(k, float(w)) for k, w in r[6]]) for r in model.to_rows()], MODEL_ROWS)


#: Name of the column that holds how many records an encoded row stands for.
WEIGHT = "__weight"


def weighted(table: DataFrame, least_shrink: float = 4.0) -> DataFrame:
    """Encoded rows with ``WEIGHT``: equal rows as one if that leaves at most 1 in ``least_shrink``, else every row by itself.

    One sketch decides, so a table that doesn't shrink is not exchanged. The counts are the same either way. The
    result is persisted.
    """
    table = table.persist()
    size = table.agg(F.count("*").alias("n"), F.approx_count_distinct(F.xxhash64(*table.columns)).alias("kinds")).first()
    if size.n and size.kinds * least_shrink <= size.n:
        whole = table.groupBy(*table.columns).agg(F.count("*").cast("double").alias(WEIGHT)).persist()
        whole.count()
        table.unpersist()
        return whole
    return table.withColumn(WEIGHT, F.lit(1.0)).persist()


def induce(df: DataFrame, nominal: list[str], ordered: list[str] = (), params: Params = Params(), base_attrs: dict[str, list[str]] | None = None, classes: list[str] | None = None) -> StructureModel:
    """One tree per class attribute over the others (or over ``base_attrs``). A null class value trains nothing."""
    from .contingency import bin_edges

    edges = {a: bin_edges(_as_number(df, a), a, params.bins) for a in ordered}
    names = [*nominal, *ordered]
    classes = classes or names
    bases = {c: [b for b in (base_attrs or {}).get(c, names) if b != c] for c in classes}
    table = weighted(encoded(df.select(*names), list(nominal), edges))
    least = 1.0 if params.prune in ("none", "pessimistic") else float(min_inst(params.min_conf, params.bounds))
    trees = {c: Node(0) for c in classes}
    ids = {c: 1 for c in classes}
    totals = table.select(WEIGHT, F.explode(F.array(*[F.struct(F.lit(c).alias("tree"), F.col(c).alias("class")) for c in classes])).alias("x")).select("x.*", WEIGHT).where("class is not null").groupBy("tree", "class").agg(F.sum(WEIGHT).alias("count"))
    for r in totals.collect():  # class values x trees
        trees[r.tree].counts[r["class"]] = float(r["count"])
    passes = 0
    for _ in range(params.max_depth):
        for root in trees.values():
            for _, leaf in root.leaves():
                leaf.open &= leaf.n >= least and len(leaf.counts) > 1
        if not any(leaf.open for root in trees.values() for _, leaf in root.leaves()):
            break
        passes += 1
        chosen: dict = {}
        cells = _candidates(_cells(table, trees, bases, params), list(ordered)).persist()
        for r in _best(cells, params, least).collect():  # cells of the frontier
            chosen.setdefault((r.tree, r.node), {}).setdefault((r.attr, r.threshold), {}).setdefault(r.branch, {})[r["class"]] = r.w
        cells.unpersist()
        for cls, root in trees.items():
            for _, leaf in list(root.leaves()):
                if not leaf.open:
                    continue
                leaf.open = False
                for (attr, threshold), branches in chosen.get((cls, leaf.id), {}).items():
                    leaf.attr, leaf.threshold = attr, threshold
                    for value, counts in sorted(branches.items()):
                        leaf.children[value] = Node(ids[cls], dict(counts))
                        ids[cls] += 1
                    if params.prune == "expected_conf" and params.mode == "lookahead" and subtree_value(leaf, params) <= exp_error_conf(leaf.counts, params.bounds, params.floor) + params.min_better:
                        leaf.collapse()
            settle(root, params)
    for root in trees.values():
        for _, leaf in root.leaves():
            leaf.open = False
        settle(root, params)
    table.unpersist()
    return StructureModel(trees, edges, params, bases, passes)


def _as_number(df: DataFrame, a: str) -> DataFrame:
    from ..sources import number

    return df.select(number(a, df.schema[a].dataType).alias(a))


def rules(model: StructureModel, drop_useless: bool = True) -> list[dict]:
    """Paths as rules; without those that can indict no record ('expected': of the training table, 'potential': of any)."""
    p = model.params
    out = []
    for cls, root in model.trees.items():
        for path, leaf in root.leaves():
            value = exp_error_conf(leaf.counts, p.bounds, p.floor)
            shares = {k: v / leaf.n for k, v in leaf.counts.items()} if leaf.n else {}
            potential = error_conf(shares, leaf.n, None, p.bounds)
            keep = value > 0 if p.useful == "expected" else potential >= p.min_conf
            if keep or not drop_useless:
                text = " and ".join(f"{a} {'=' if t is None else '<=' if v == 'le' else '>'} {v if t is None else t}" for a, t, v in path) or "true"
                out.append({"class_attr": cls, "rule": text, "n": leaf.n, "predicted": leaf.predicted, "exp_conf": value, "potential": potential})
    return out
