"""Queries that once made their data up: what they answer comes from the given tables, on small ones with holes too."""

import datetime as dt
import itertools
import random
from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

from auditloom.logic.formula import And, Atom, Or, Rule, from_json, predicates
from auditloom.logic.rulegen import check_rules, domains_of, generate_rules
from auditloom.logic.satisfy import Domain, can_add
from auditloom.plans import catalogue
from auditloom.plans.catalogue import ORACLES, QUERIES
from auditloom.sources import orders_wide

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_nationkey int, c_mktsegment string, c_acctbal double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_linenumber int, l_quantity double",
    "events": "event_id long, value double",
}


@pytest.fixture(scope="module")
def given(spark, tmp_path_factory):
    """A folder of small tables, with nulls in what is drawn from."""
    home = str(tmp_path_factory.mktemp("given"))
    rows = {
        "region": [(0, "ASIA"), (1, "EUROPE")],
        "nation": [(i, f"N{i}", i % 2) for i in range(5)],
        "customer": [(i, i % 5, "XY"[i % 2], i * 10.5 - 50) for i in range(40)],
        "orders": [(i, i % 40, "FOP"[i % 7 % 3] if i % 11 else None, 1000.0 + 997.5 * i if i % 13 else None, dt.datetime(1995, 1, 2) + dt.timedelta(days=i), ["1-URGENT", "2-HIGH", "5-LOW", None][i % 4]) for i in range(300)],
        "lineitem": [(i, i % 3 + 1 if i % 5 else None, float(i % 4 + 1) if i % 7 else None) for i in range(100)],
        "events": [(i, i * 0.75 if i % 9 else None) for i in range(200)],
    }
    for name, schema in SCHEMAS.items():
        spark.createDataFrame(rows[name], schema).coalesce(1).write.parquet(f"{home}/{name}.parquet")
    return home


def agreed(spark, folder, name):
    """The query's rows on a folder, which must be those of its SQL there."""
    con = duckdb.connect()
    for t in SCHEMAS:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet{'' if folder.startswith('/root') else '/*.parquet'}'")
    df = QUERIES[name](spark, folder)
    got = sorted((tuple(r[c] for c in sorted(df.columns)) for r in df.collect()), key=str)
    result = con.execute(ORACLES[name])
    names = [x[0] for x in result.description]
    assert sorted(names) == sorted(df.columns)
    assert got == sorted((tuple(r[names.index(c)] for c in sorted(names)) for r in result.fetchall()), key=str)
    return [r.asDict() for r in df.collect()]


def test_a10_enumerates_the_values_that_lineitem_has(spark, given, sf_dir):
    agreed(spark, sf_dir, "a10_domain_enumeration")
    every = itertools.product((1, 2, 3, None), (1.0, 2.0, 3.0, 4.0, None))
    models = sum(catalogue._SMALL.holds({"l_linenumber": a, "l_quantity": b}) for a, b in every)
    assert agreed(spark, given, "a10_domain_enumeration") == [{"formula_id": "small", "model_n": models}]


def test_b01_draws_a_priority_for_every_order(spark, given, sf_dir):
    agreed(spark, sf_dir, "b01_uniform")
    rows = agreed(spark, given, "b01_uniform")
    assert sum(r["n"] for r in rows) == 300 and {r["value"] for r in rows} == {"1-URGENT", "2-HIGH", "5-LOW"}
    assert all(75 < r["n"] < 125 for r in rows)


def test_b02_draws_prices_like_those_of_the_orders(spark, given, sf_dir):
    agreed(spark, sf_dir, "b02_normal")
    rows = agreed(spark, given, "b02_normal")
    n = sum(r["n"] for r in rows)
    assert n == 300 and min(r["value"] for r in rows) >= 1 and max(r["value"] for r in rows) <= 300
    assert 135 < sum(r["value"] * r["n"] for r in rows) / n < 165


def test_b03_draws_values_like_those_of_the_events(spark, given, sf_dir):
    agreed(spark, sf_dir, "b03_exponential")
    rows = agreed(spark, given, "b03_exponential")
    n = sum(r["n"] for r in rows)
    assert n == 200 and max(r["value"] for r in rows) <= 150 and 45 < sum(r["value"] * r["n"] for r in rows) / n < 90


def test_b04_draws_a_status_for_every_order(spark, given, sf_dir):
    agreed(spark, sf_dir, "b04_categorical")
    rows = {r["value"]: r["n"] for r in agreed(spark, given, "b04_categorical")}
    assert sum(rows.values()) == 300 and set(rows) == set("FOP") and rows["F"] > max(rows["O"], rows["P"])


def test_b05_draws_nations_of_the_region_drawn(spark, given, sf_dir):
    agreed(spark, sf_dir, "b05_network_sample")
    rows = agreed(spark, given, "b05_network_sample")
    assert sum(r["n"] for r in rows) == 300
    assert {(r["v1"], r["v2"]) for r in rows} == {("ASIA", "N0"), ("ASIA", "N2"), ("ASIA", "N4"), ("EUROPE", "N1"), ("EUROPE", "N3")}


def test_b07_draws_nations_whatever_the_region(spark, given, sf_dir):
    agreed(spark, sf_dir, "b07_independent")
    rows = agreed(spark, given, "b07_independent")
    assert sum(r["n"] for r in rows) == 300
    assert {(r["v1"], r["v2"]) for r in rows} == {(r, f"N{n}") for r in ("ASIA", "EUROPE") for n in range(5)}


def brute_domains(spark, folder):
    """Values of the texts and ends of the numbers, from all rows on the driver."""
    rows = [r.asDict() for r in orders_wide(spark, folder).drop("rid").collect()]
    held = {k: sorted({r[k] for r in rows} - {None}) for k in rows[0]}
    return {k: Domain(tuple(v)) if isinstance(v[0], str) else Domain(None, v[0], v[-1]) for k, v in held.items()}


def test_a14_draws_its_rules_over_the_orders(spark, given, monkeypatch):
    seen = []
    monkeypatch.setattr(catalogue, "generate_rules", lambda domains, *a, **k: seen.append(domains) or generate_rules(domains, *a, **k))
    rows = {r.check: r.n for r in QUERIES["a14_natural_set_report"](spark, given).collect()}
    assert seen == [brute_domains(spark, given)]
    assert rows == {"rules": len(generate_rules(seen[0], 40, seed=42)), "natural": 1, "refuted": 1, "exact": 1}


def test_domains_without_values(spark):
    none = domains_of(spark.createDataFrame([], "a string, b string, x double"))
    assert none == {"a": Domain(()), "b": Domain(()), "x": Domain(None, 0.0, -1.0)} and generate_rules(none, 5) == []
    some = domains_of(spark.createDataFrame([("p", None, 1.5), (None, None, 3.2), ("o", None, None)], "a string, b string, x double"))
    assert some == {"a": Domain(("o", "p")), "b": Domain(()), "x": Domain(None, 1.0, 4.0)}
    assert all("b" not in r.premise.attributes() | r.consequence.attributes() for r in generate_rules(some, 5, max_tries=500))


def test_a15_checks_rules_over_the_orders(spark, given):
    domains, kept = brute_domains(spark, given), []
    some = generate_rules(domains, 5, max_atoms=1, max_depth=0, seed=7)
    for r in some:
        kept += [r] if can_add(kept, r, domains, mode="global") else []
    assert {r.mode: r.rules for r in QUERIES["a15_global_check"](spark, given).collect()} == {"pairwise": len(some), "global": len(kept)}
    seen = []
    with pytest.MonkeyPatch.context() as m:
        m.setattr(catalogue, "can_add", lambda rules, r, ds, mode: seen.append(ds) or can_add(rules, r, ds, mode))
        QUERIES["a15_global_check"](spark, given)
    assert seen == [domains] * len(some)


def test_a17_texts_say_what_the_rules_say_of_the_orders(spark, given):
    """Each premise's SQL text and JSON hold for the same orders."""
    wide = orders_wide(spark, given).persist()
    found = QUERIES["a17_rule_texts"](spark, given).collect()
    assert len(found) == 20 and all(r.same for r in found)
    rows = [r.asDict() for r in wide.collect()]
    counts = wide.agg(*[F.expr(f"count_if({r.premise})").alias(r.rule_id) for r in found]).first()
    assert {r.rule_id: sum(from_json(r.premise_json).holds(x) for x in rows) for r in found} == counts.asDict()
    wide.unpersist()


def test_b08_adjusts_every_order(spark, given):
    (df,), rs = catalogue._adjusted(spark, given, 15, max_passes=4)
    rows = [r.asDict() for r in df.collect()]
    assert sorted(r["rid"] for r in rows) == list(range(300)) and len(rs) == 15
    assert all(r["residual_violations"] == sum(not rule.holds(r) for rule in rs) for r in rows)
    before = {r.rid: r.asDict() for r in orders_wide(spark, given).collect()}
    assert all({k: r[k] for k in before[0]} == before[r["rid"]] for r in rows if all(rule.holds(before[r["rid"]]) for rule in rs))
    done = [r for r in rows if r["residual_violations"] == 0]
    want = {rule.id: (sum(rule.premise.holds(r) for r in done), 0) for rule in rs}
    assert {r.rule_id: (r.premise_n, r.violated_n) for r in QUERIES["b08_adjusted_table"](spark, given).collect()} == want


def test_compiled_rules_say_what_rules_say():
    rs = [*generate_rules(catalogue.DOMAINS, 60, seed=5, p_null_atom=0.2, p_relational=0.3), Rule("none", And(), Or()), Rule("odd", Atom("n1", "=", None), Atom("x", "<", float("nan")))]
    rng = random.Random(3)
    some = lambda d: rng.choice([None, *d.values]) if d.values else rng.choice([None, float("nan"), d.low, d.high, rng.uniform(d.low, d.high)])
    for row in ({n: some(d) for n, d in catalogue.DOMAINS.items()} for _ in range(300)):
        assert list(predicates(rs)(row)) == [r.holds(row) for r in rs]
        assert list(predicates([r.premise for r in rs])(row)) == [r.premise.holds(row) for r in rs]


def test_no_rules_no_rows(spark):
    assert check_rules(spark.range(3), []).collect() == []


def test_b09_counts_every_order_in_both_ways(spark, given):
    choices = ("drawn", "least_broken")
    frames, rs = catalogue._adjusted(spark, given, 40, 3, choices, 0.2)
    want = {c: Counter(sum(not rule.holds(r.asDict()) for rule in rs) for r in df.collect()) for c, df in zip(choices, frames, strict=True)}
    got = {c: Counter() for c in choices}
    for r in QUERIES["b09_residuals"](spark, given).collect():
        got[r.choice][r.residual_violations] += r.n
    assert got == want and [sum(x.values()) for x in got.values()] == [300, 300] and len(rs) == 40
    assert got["least_broken"][0] > got["drawn"][0]
