"""Deviation detection: error confidences, ranking, corrections and explanations, without an exchange but for ranking."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import KINDS, error_conf, error_conf_sql
from .tree import StructureModel, encoded, routes


_FINDING = ("attr", "observed", "predicted", "p_top", "p_obs", "n", "conf")


def _nodes(root) -> list:
    out, todo = [], [root]
    while todo:
        n = todo.pop()
        out.append(n)
        todo += n.children.values()
    return sorted(out, key=lambda n: n.id)


def _measured(n, c, measure: str, bounds) -> tuple[float, float, float]:
    """(highest share, share of class c, deviation measure) in a leaf."""
    shares = {k: v / n.n for k, v in n.counts.items()} if n.n else {}
    top, p = max(shares.values(), default=0.0), shares.get(c, 0.0)
    if measure == "error_conf":
        return top, p, error_conf(shares, n.n, c, bounds)
    return top, p, {"one_minus": 1 - p, "top_prob": 0.0 if c == n.predicted else top, "difference": top - p}[measure]


def _values(trees: dict, edges: dict) -> dict[str, list[str]]:
    """Per attribute the encoded values that tell branches apart; a value's code is its place from 1, 0 is any other."""
    out: dict[str, set] = {}
    for root in trees.values():
        for n in _nodes(root):
            if n.attr is not None:
                out.setdefault(n.attr, set()).update(map(str, range(len(edges[n.attr]) + 1)) if n.attr in edges else n.children)
    return {a: sorted(v, key=int if a in edges else None) for a, v in sorted(out.items())}


def _leaf(root, values: dict[str, list[str]]) -> Column:
    """Place of the node where a record ends, by one look-up a level in a table of transitions; needs ``__codes``."""
    nodes, attrs = _nodes(root), list(values)
    place = {n.id: i for i, n in enumerate(nodes)}
    width = 1 + max((len(v) for v in values.values()), default=0)
    onward, asked = [], []
    for i, n in enumerate(nodes):
        row = [i] * width
        asked.append(attrs.index(n.attr) if n.attr is not None else 0)
        if n.attr is not None:
            for code, v in enumerate(values[n.attr], 1):
                branch = v if n.threshold is None else "le" if int(v) <= n.threshold else "gt"
                if branch in n.children:
                    row[code] = place[n.children[branch].id]
        onward += row

    def depth(n) -> int:
        return 1 + max(map(depth, n.children.values()), default=-1)

    at = F.lit(place[root.id])
    for _ in range(depth(root)):
        at = F.get(F.lit(onward), at * width + F.get(F.col("__codes"), F.get(F.lit(asked), at)))
    return at


def _direct(cls: str, root, model: StructureModel, measure: str, null_class: str, number: int) -> Column:
    """A finding from tables worked out beforehand: place of the leaf x place of the class value."""
    nodes, classes = _nodes(root), _classes(root)
    cells = [[_measured(n, c, measure, model.params.bounds) for c in (None, *classes)] for n in nodes]
    leaf = F.get("__leaves", F.lit(number))
    spot = leaf * (len(classes) + 1) + F.get("__kinds", F.lit(number))
    conf = F.get(F.lit([x[2] for row in cells for x in row]), spot)
    parts = (F.lit(cls), F.col(f"__coded.{cls}"), F.get(F.lit([n.predicted or "" for n in nodes]), leaf), F.get(F.lit([row[0][0] for row in cells]), leaf), F.get(F.lit([x[1] for row in cells for x in row]), spot), F.get(F.lit([float(n.n) for n in nodes]), leaf))
    return F.struct(*[v.alias(k) for k, v in zip(_FINDING, (*parts, F.when(F.col(f"__coded.{cls}").isNull(), 0.0).otherwise(conf) if null_class == "skip" else conf), strict=True)])


def _classes(root) -> list[str]:
    return sorted({c for n in _nodes(root) for c in n.counts})


def _mixed(cls: str, root, model: StructureModel) -> Column:
    """Observed value, class shares and n of a record that may end in several leaves."""
    nodes = _nodes(root)
    place = {n.id: i for i, n in enumerate(nodes)}
    classes = _classes(root)
    spots = F.lit([place.get(i, 0) for i in range(max(place) + 1)])
    sizes, shares = F.lit([float(n.n) for n in nodes]), F.lit([n.counts.get(c, 0.0) / n.n if n.n else 0.0 for n in nodes for c in classes])
    at = F.expr(routes(root, model.params))
    p = F.transform(F.sequence(F.lit(0), F.lit(len(classes) - 1)), lambda i: F.aggregate(at, F.lit(0.0), lambda s, r: s + r["w"] * F.get(shares, F.get(spots, r["node"]) * len(classes) + i)))
    n = F.aggregate(at, F.lit(0.0), lambda s, r: s + r["w"] * F.get(sizes, F.get(spots, r["node"])))
    return F.struct(F.lit(cls).alias("attr"), F.col(cls).alias("observed"), F.lit(classes).alias("classes"), p.alias("p"), n.alias("n"))


def _exact(bounds):
    """Error confidences with exact binomial bounds, in Arrow batches, each distinct triple worked out once."""

    @F.pandas_udf("array<double>")
    def conf(tops: pd.Series, seen: pd.Series, sizes: pd.Series) -> pd.Series:
        known: dict = {}

        def one(key: tuple) -> float:
            if key not in known:
                top, p, n = key
                known[key] = 0.0 if n <= 0 or p >= top else max(0.0, bounds.value(top, n, -1) - bounds.value(p, n, 1))
            return known[key]

        return pd.Series([None if t is None else [one(k) for k in zip(t, p, n, strict=True)] for t, p, n in zip(tops, seen, sizes, strict=True)])

    return conf


def findings(df: DataFrame, model: StructureModel, measure: str = "error_conf", null_class: str = "skip") -> DataFrame:
    """Adds ``findings``: for every tree the observed and predicted value, their shares, n and the deviation measure.

    One projection over the table. Records without nulls on their paths take table look-ups; the others mix the
    distributions of several leaves, P = sum of w P_leaf, n = sum of w n_leaf. ``null_class``: 'skip' passes
    over missing observed values, 'unseen' gives them probability 0. A column named ``findings`` is replaced.
    """
    bounds = model.params.bounds
    trees = {c: t for c, t in model.trees.items() if t.counts}
    rows = df.drop("findings")
    coded = encoded(rows.withColumn("__row", F.struct(*rows.columns)), [c for c in _names(model) if c not in model.edges], model.edges)
    values = _values(trees, model.edges)
    blank = F.lit(False)
    for a in values:
        blank = blank | F.col(a).isNull()
    place = lambda known, c: F.coalesce(F.array_position(F.lit(known), F.col(c)).cast("int"), F.lit(0))
    codes = F.array(*[place(v, a) for a, v in values.items()]) if values else F.array(F.lit(0))
    kinds = F.array(*[place(_classes(t), c) for c, t in trees.items()])
    mixed = F.when(blank, F.array(*[_mixed(c, t, model) for c, t in trees.items()]))
    own = sorted({*trees, *values})
    coded = coded.select("__row", F.struct(*own).alias("__coded"), mixed.alias("__mixed"), codes.alias("__codes"), kinds.alias("__kinds"))
    coded = coded.withColumn("__leaves", F.array(*[_leaf(t, values) for t in trees.values()]))
    fast = F.array(*[_direct(c, t, model, measure, null_class, i) for i, (c, t) in enumerate(trees.items())])
    deviation = {
        "error_conf": error_conf_sql("x.p_top", "x.p_obs", "x.n", bounds) if bounds.kind in KINDS else "element_at(__exact, i + 1)",
        "one_minus": "1D - x.p_obs",
        "top_prob": "CASE WHEN x.observed = x.predicted THEN 0D ELSE x.p_top END",
        "difference": "x.p_top - x.p_obs",
    }[measure]
    guard = "x.observed IS NULL" if null_class == "skip" else "false"
    told = "transform(__mixed, y -> named_struct('attr', y.attr, 'observed', y.observed, 'predicted', element_at(y.classes, cast(array_position(y.p, array_max(y.p)) AS int)), 'p_top', array_max(y.p), 'p_obs', coalesce(get(y.p, cast(array_position(y.classes, y.observed) AS int) - 1), 0D), 'n', y.n))"
    coded = coded.select("__row", F.when(F.col("__mixed").isNull(), fast).alias("__fast"), F.expr(told).alias("__told"))
    if "__exact" in deviation:
        parts = [F.expr(f"transform(__told, x -> x.{k})") for k in ("p_top", "p_obs", "n")]
        coded = coded.withColumn("__exact", _exact(bounds)(*parts))
    slow = F.expr(f"transform(__told, (x, i) -> named_struct('attr', x.attr, 'observed', x.observed, 'predicted', x.predicted, 'p_top', x.p_top, 'p_obs', x.p_obs, 'n', x.n, 'conf', CASE WHEN {guard} OR x.n <= 0 THEN 0D ELSE {deviation} END))")
    return coded.select("__row.*", F.coalesce("__fast", slow).alias("findings"))


def _names(model: StructureModel) -> list[str]:
    return sorted({*model.trees, *(b for bs in model.bases.values() for b in bs)})


def score(df: DataFrame, model: StructureModel, measure: str = "error_conf", combine: str = "max", null_class: str = "skip") -> DataFrame:
    """Adds findings, ``conf`` (the highest, or the sum of all), ``worst_attr`` and ``proposal``, in place of columns so named."""
    rows = findings(df.drop("conf", "worst_attr", "proposal"), model, measure, null_class)
    order = {a: i for i, a in enumerate(model.trees)}
    rank = F.create_map(*[F.lit(x) for a, i in order.items() for x in (a, -i)])
    worst = F.array_max(F.transform("findings", lambda f: F.struct(F.round(f["conf"], 12).alias("conf"), rank[f["attr"]].alias("first"), f["attr"].alias("attr"), f["predicted"].alias("predicted"))))
    rows = rows.withColumn("__worst", worst)
    conf = F.col("__worst.conf") if combine == "max" else F.aggregate("findings", F.lit(0.0), lambda s, f: s + f["conf"])
    return rows.withColumn("conf", conf).withColumn("worst_attr", F.when(F.col("conf") > 0, F.col("__worst.attr"))).withColumn("proposal", F.when(F.col("conf") > 0, F.col("__worst.predicted"))).drop("__worst")


def flag(scored: DataFrame, min_conf: float = 0.8) -> DataFrame:
    return scored.withColumn("flagged", F.col("conf") >= min_conf)


def suspects(scored: DataFrame, n: int, key: str = "rid", min_conf: float = 0.0) -> DataFrame:
    """The n records of the highest error confidence, each partition sending its own n at most."""
    return scored.where(F.col("conf") >= min_conf).orderBy(F.desc("conf"), key).limit(n)


def correct(scored: DataFrame, model: StructureModel, min_conf: float = 0.8) -> DataFrame:
    """Nominal values replaced by the proposal of the classifier that is surest they are wrong."""
    use = (F.col("conf") >= min_conf) & F.col("proposal").isNotNull()
    return scored.select(*[F.when(use & (F.col("worst_attr") == c), F.col("proposal").cast(scored.schema[c].dataType)).otherwise(F.col(c)).alias(c) if c in model.trees and c not in model.edges else F.col(c) for c in scored.columns])


def correct_jointly(scored: DataFrame, model: StructureModel, min_conf: float = 0.8) -> DataFrame:
    """The one nominal value of a flagged record whose change leaves least to find, replaced by its tree's prediction.

    Where attributes determine each other, the tree of the right one may be the surer, as it looks at the wrong one.
    So every attribute that its own tree doubts is tried: the record is scored again with the prediction in its place,
    and the change with the fewest findings of ``min_conf`` and then the least confidence left is made, if that clears one.
    Equal trials go to the surer finding. Only flagged records are scored again, once for each doubted attribute, and
    exchanged once by their values, so no column may be a map; equal records stay as many as they are. A reader of
    ``scored`` reads it twice.
    """
    use = F.col("conf") >= min_conf
    trees = [c for c in model.trees if c not in model.edges]
    left = lambda fs: F.size(F.filter(fs, lambda f: f["conf"] >= min_conf))

    def trial_of(i: int, c: str) -> Column:
        doubt = F.get(F.filter("findings", lambda f: (f["attr"] == c) & (f["conf"] > 0)), F.lit(0))
        return F.when(doubt["predicted"].isNotNull(), F.struct(F.lit(i).alias("place"), doubt["conf"].alias("conf"), doubt["predicted"].alias("new")))

    trials = F.filter(F.array(*[trial_of(i, c) for i, c in enumerate(trees)]), lambda t: t.isNotNull())
    rows = scored.where(use).select(F.struct(*scored.columns).alias("__was"), trials.alias("__trials"))
    rows = rows.select("__was", F.greatest(F.size("__trials"), F.lit(1)).alias("__tries"), F.explode_outer("__trials").alias("__try"))
    new = lambda i, c: F.when(F.col("__try.place") == i, F.col("__try.new").cast(scored.schema[c].dataType))
    put = {c: new(i, c) for i, c in enumerate(trees)}
    again = findings(rows.select("__was", "__tries", "__try", *[(F.coalesce(put[c], F.col(f"__was.{c}")) if c in put else F.col(f"__was.{c}")).alias(c) for c in _names(model)]), model)
    rest = F.round(F.aggregate("findings", F.lit(0.0), lambda s, f: s + f["conf"]), 9)
    told = F.when(F.col("__try").isNotNull(), F.struct(left(F.col("findings")).alias("left"), rest.alias("rest"), (-F.col("__try.conf")).alias("doubt"), F.col("__try.place").alias("place"), F.col("__try.new").alias("new")))
    best = again.groupBy("__was").agg(F.min(told).alias("__try"), (F.count("*") / F.first("__tries")).cast("int").alias("__copies"))
    best = best.withColumn("__try", F.when(F.col("__try.left") < left(F.col("__was.findings")), F.col("__try"))).withColumn("__copy", F.explode(F.sequence(F.lit(1), "__copies")))
    changed = best.select(*[(F.coalesce(put[c], F.col(f"__was.{c}")) if c in put else F.col(f"__was.{c}")).alias(c) for c in scored.columns])
    return scored.where(~use).unionByName(changed)


def complete(df: DataFrame, model: StructureModel, min_share: float = 0.8) -> DataFrame:
    """Missing nominal values filled by the prediction, where its share is at least ``min_share``."""
    rows = findings(df, model, null_class="skip")

    def fill_of(c: str) -> Column:
        sure = F.filter("findings", lambda f: (f["attr"] == c) & (f["p_top"] >= min_share))
        return F.when(F.size(sure) > 0, F.get(sure, F.lit(0))["predicted"])

    fill = {c: fill_of(c) for c in model.trees if c not in model.edges}
    return rows.select(*[F.coalesce(F.col(c), fill[c].cast(df.schema[c].dataType)).alias(c) if c in fill else F.col(c) for c in df.columns])


def explain(scored: DataFrame, min_conf: float = 0.8, key: str = "rid") -> DataFrame:
    """One row for each classifier that indicts a record."""
    return scored.select(key, F.explode(F.filter("findings", lambda f: f["conf"] >= min_conf)).alias("f")).select(key, "f.*")


def apply_decisions(scored: DataFrame, decisions: DataFrame, key: str = "rid") -> DataFrame:
    """Adds ``decision`` of an expert for (record, attribute); rejected findings are no longer flagged."""
    d = decisions.select(F.col(key).alias("__k"), F.col("attr").alias("__a"), "decision")
    rows = scored.join(d, (F.col(key) == F.col("__k")) & (F.col("worst_attr") == F.col("__a")), "left").drop("__k", "__a")
    return rows.withColumn("conf", F.when(F.col("decision") == "reject", 0.0).otherwise(F.col("conf")))
