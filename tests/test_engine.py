"""Queries against their SQL, and induction and scoring on small tables."""

import decimal
import random

import duckdb
import pytest
from pyspark.sql import functions as F

from auditloom.logic.formula import And, Atom, Or, Rule
from auditloom.logic.rulegen import estimated_share, generate_rules
from auditloom.logic.satisfy import Domain
from auditloom.operators import alternatives, families, generate, score
from auditloom.operators.tree import Params, StructureModel, induce, model_table, rules
from auditloom.plans.catalogue import DOMAINS, ORACLES, QUERIES, base_run, generated
from auditloom.streaming import audit_stream, run_once

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def plain(v):
    return round(float(v), 5) if isinstance(v, (float, decimal.Decimal)) else v


CHOSEN = "c20_any_classifier c34_regression_conf g_rules_about g_sql_confidence a05_complement_partition b06_fit_cpts b12_wrong_value b16_duplicate_delete b19_truth_diff c03_equal_freq_bins c07_gain_ratio c09_threshold_split c11_fractional_counts c15_bounds c19_record_conf c26_expected_conf c28_rules c38_complete c39_decisions d04_rule_sum e01_detection e05_correction w06_single_premise w08_controls o_asof s_tumbling s_session s_repeated_loads s_drift w07_two_premises w11_load_check c25_min_inst c30_constraints o_join_full o_set_except o_agg_sets o_agg_statistics o_win_rank o_win_cume o_range_bins o_date o_array_map".split()


@pytest.mark.parametrize("name", CHOSEN)
def test_query(spark, sf_dir, duck, name):
    df = QUERIES[name](spark, sf_dir)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=str)
    result = duck.execute(ORACLES[name])
    names = [x[0] for x in result.description]
    assert sorted(names) == cols
    assert got == sorted((tuple(plain(r[names.index(c)]) for c in cols) for r in result.fetchall()), key=str)


@pytest.fixture(scope="module")
def toy(spark):
    rows = [(i, "ab"[i % 2], "xy"[i % 2] if i % 97 else "z", float(i % 50)) for i in range(3000)]
    return spark.createDataFrame(rows, "rid long, a string, b string, q double")


def test_scores_with_nulls_and_models_saved(toy):
    m = induce(toy, ["a", "b"], ["q"], Params(floor=0.8, min_better=0.0))
    assert {r["rule"] for r in rules(m) if r["class_attr"] == "b"} == {"a = a", "a = b"}
    again = StructureModel.from_json(m.to_json())
    some = toy.withColumn("a", F.when(F.col("rid") % 5 != 0, F.col("a")))
    for model in (m, again):
        out = {r.rid: r for r in score.score(some, model).collect()}
        assert len(out) == 3000
        assert out[97].conf > 0.9 and out[97].worst_attr == "b" and out[97].proposal == "y" and out[1].conf == 0
        mixed = next(f for f in out[0].findings if f.attr == "b")
        assert mixed.n == pytest.approx(1500) and mixed.p_top == pytest.approx(sum(max(0, c) for c in [0.5 * x for x in (1484 / 1500,)]), abs=0.01)


def test_stream_equals_batch(spark, toy, tmp_path):
    m = induce(toy, ["a", "b"], [], Params(floor=0.8, min_better=0.0))
    toy.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(toy.schema).parquet(str(tmp_path / "in"))
    got = run_once(audit_stream(stream, m).select("rid", "conf", "flagged"), "audited")
    want = score.flag(score.score(toy, m)).select("rid", "conf", "flagged")
    assert sorted(got.collect()) == sorted(want.collect())


def test_generated_tables_keep_their_rules(spark):
    df, rs = generated(spark, 800, 12, max_passes=4)
    rows = [r.asDict() for r in df.collect()]
    done = [r for r in rows if r["residual_violations"] == 0]
    assert len(done) > 0.7 * len(rows) and all(rule.holds(r) for r in done for rule in rs)
    assert rows == [r.asDict() for r in generated(spark, 800, 12, max_passes=4)[0].collect()]
    assert set(DOMAINS) <= set(df.columns) and isinstance(generate.Uniform(("a",)), generate.Uniform)


def test_conflicting_rules_are_mended_by_leaving_a_premise(spark):
    """Two rules that can't both hold for a = x, b = y: only a change of a premise helps."""
    domains = {"a": Domain(tuple("xz")), "b": Domain(tuple("yz")), "c": Domain(tuple("pq"))}
    rs = [Rule("r0", Atom("a", "=", "x"), Atom("c", "=", "p")), Rule("r1", Atom("b", "=", "y"), Atom("c", "=", "q"))]
    df = spark.createDataFrame([(i, "xz"[i % 2], "yz"[i // 2 % 2], "pq"[i % 3 % 2]) for i in range(60)], "rid long, a string, b string, c string")
    out = {c: [r.asDict() for r in generate.repair(df, rs, domains, 3, choice=c).collect()] for c in ("drawn", "least_broken")}
    assert sum(r["residual_violations"] > 0 for r in out["drawn"]) == 15
    assert all(r["residual_violations"] == 0 and all(rule.holds(r) for rule in rs) for r in out["least_broken"])
    assert all(r["a"] and r["b"] and r["c"] for r in out["least_broken"])


def test_a_rule_may_ask_for_a_null(spark):
    df = spark.range(4).selectExpr("id AS rid", "'x' AS a", "'y' AS b")
    out = generate.repair(df, [Rule("r0", Atom("a", "=", "x"), Atom("b", "isnull"))], {"a": Domain(("x",)), "b": Domain(("y",))})
    assert [(r.b, r.residual_violations) for r in out.collect()] == [(None, 0)] * 4


def test_premises_are_bounded():
    rs = generate_rules(DOMAINS, 30, seed=3, max_share=0.2)
    assert len(rs) == 30 and all(estimated_share(r.premise, DOMAINS) <= 0.2 for r in rs)
    assert estimated_share(And(Atom("n1", "=", "a"), Atom("n2", "<>", "b")), DOMAINS) == pytest.approx(0.25)
    assert estimated_share(Or(Atom("n1", "=", "a"), Atom("x", "<", 50)), DOMAINS) == pytest.approx(2 / 3)


def test_base_setting_is_specific(spark):
    some, none = (base_run(spark, 2_000, n, 1.0).first() for n in (40, 0))
    assert some.specificity > 0.97 and none.specificity > 0.97 and some.sensitivity >= none.sensitivity


def test_neighbours_equal_brute_force(spark):
    """No block hides a nearer record; nulls agree with nothing; whoever is alone in its values is answered too."""
    rng = random.Random(3)
    rows = [(n, rng.choice("xyz") if n % 9 else None, *(rng.choice([*"abc", None]) for _ in range(3))) for n in range(150)] + [(150, "x", "only", "one", None), (151, "y", None, None, None)]
    df = spark.createDataFrame(rows, "rid long, cls string, a string, b string, c string").repartition(3)
    want = {}
    for q in rows:
        near = sorted((-sum(x is not None and x == y for x, y in zip(q[2:], r[2:])), r[0], r[1]) for r in rows if r[0] != q[0] and r[1] is not None)[:5]
        votes = [x[2] for x in near]
        want[q[0]] = max((votes.count(v), v) for v in votes)[1]
    assert sorted(tuple(r) for r in alternatives.neighbours(df, df, "cls", ["a", "b", "c"]).collect()) == sorted(want.items())
    assert alternatives.neighbours(df.limit(1), df.limit(1), "cls", ["a", "b", "c"]).first().predicted is None


def small(spark):
    rng = random.Random(5)
    rows = [(i, a, "xyz"["abc".index(a)] if i % 50 else "y", "pq"[rng.randrange(2)]) for i, a in enumerate(rng.choices("abc", k=900))]
    return spark.createDataFrame(rows, "rid long, a string, b string, c string")


def test_model_as_table(spark):
    m = induce(small(spark), ["a", "b", "c"], [], Params(floor=0.8))
    back = StructureModel.from_rows([tuple(r) for r in model_table(spark, m).collect()], m.edges, m.params, m.bases)
    assert back.to_json() == m.to_json()


def test_families_agree_with_the_leaves(spark):
    """One rule finds b from a; Bayes agrees on the predictions; what is null or nowhere has no finding."""
    df = small(spark)
    rule, bayes = (families.audit_with(df, [f]) for f in (families.one_rule(df, "b", ["a", "c"]), families.naive_bayes(df, "b", ["a", "c"])))
    counts = {}
    for r in df.collect():
        counts.setdefault(r.a, {}).setdefault(r.b, 0)
        counts[r.a][r.b] += 1
    for r in rule.collect():
        f, n = r.findings[0], sum(counts[r.a].values())
        assert (f.predicted, f.n) == (max(counts[r.a], key=counts[r.a].get), n) and abs(f.p_obs - counts[r.a][r.b] / n) < 1e-12
        assert (r.proposal == f.predicted) == (r.conf > 0)
    assert {(r.rid, r.findings[0].predicted) for r in bayes.collect()} == {(r.rid, r.findings[0].predicted) for r in rule.collect()}
    holed = df.withColumn("b", F.when(F.col("rid") % 7 > 0, F.col("b")))
    both = families.audit_with(holed, [families.prior(holed, "b"), families.nearest(holed, "b", ["a"], 5)])
    assert {(r.b is None, len(r.findings)) for r in both.collect()} == {(True, 0), (False, 2)}
    none = df.limit(0)
    assert families.audit_with(none, [families.prior(none, "b"), families.one_rule(none, "b", ["a"]), families.naive_bayes(none, "b", ["a"])]).count() == 0


def test_several_predictors(spark):
    rng = random.Random(3)
    rows = [(i, float(x), y, 4.0 + 2 * x - 3 * y if i else 900.0) for i, (x, y) in enumerate((rng.randrange(100), rng.random()) for _ in range(800))]
    df = spark.createDataFrame(rows, "rid long, x double, y double, z double")
    assert [round(v, 6) for v in families.fit_linear(df.where("rid > 0"), "z", ["x", "y"])] == [4.0, 2.0, -3.0]
    s = score.flag(families.audit_with(df, [families.regression(df, "z", ["x", "y"], 4)]))
    assert 0 in {r.rid for r in s.where("flagged").collect()} or s.where("rid = 0").first().conf > 0


def test_joint_correction_finds_the_wrong_cell(spark):
    """Three attributes say the same; where one is off, the two that look at it are doubted too."""
    rows = [(i, v, v, v if i != 4 else "bca"["abc".index(v)]) for i, v in enumerate("abc" * 200)]
    df = spark.createDataFrame(rows, "rid long, a string, b string, c string")
    m = induce(df, ["a", "b", "c"], [], Params(floor=0.8))
    done = score.correct_jointly(score.score(df, m), m)
    assert done.columns == score.score(df, m).columns and done.count() == df.count()
    r = done.where("rid = 4").first()
    assert r.a == r.b == r.c == rows[4][1]
    assert done.join(df, ["rid", "a", "b", "c"]).count() == len(rows) - 1
