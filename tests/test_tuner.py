import itertools
import json
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from ruletune import queries
from ruletune.functions import similarity as sim
from ruletune.operators import baselines, candidates, execute, prune, scoring, signature
from ruletune.plans import evaluate, model, objective, search
from ruletune.plans.rules import BoundTest, MatchRule, OpenTest, RuleSet, is_instance, parse_rules, score_name, suggest_rules, tightest
from ruletune.sources import dirty, examples, running, tables

TESTS = running.RULES.open_tests
FNAMES = ("edit", "gram2", "jac_tok")


def keys(df):
    return {(r["tid"], r["fn"], r["theta"]) for r in df.select("tid", "fn", "theta").collect()}


def pair(spark, a, b, fn):
    f = sim.similarity(fn)
    frame = spark.createDataFrame([(a, b)], "a string, b string").select(sim.FORMS[f.form](F.col("a")).alias("a"), sim.FORMS[f.form](F.col("b")).alias("b"))
    return frame.select(f.score(F.col("a"), F.col("b")).alias("s")).first()["s"]


def random_scores(spark, rng, n=40, fns=FNAMES, nulls=0.1):
    rows = [(i, i + 1000, rng.random() < 0.4, *(None if rng.random() < nulls else rng.randint(0, 6) / 6 for _ in fns)) for i in range(n)]
    return spark.createDataFrame(rows, "lid long, rid long, label boolean, " + ", ".join(f"{score_name('x', f)} double" for f in fns))


# --- similarity ---


def test_golden_similarities(spark):
    a, b = "Jeffrey Yi", "Jeffery Yi"
    assert pair(spark, a, b, "edit") == 0.8
    assert pair(spark, a, b, "jac_tok") == pytest.approx(1 / 3)
    assert pair(spark, a, b, "gram2") == pytest.approx(6 / 12)
    got = {(r["lid"], r["rid"]): r for r in running.scores(spark).collect()}
    for x, y in itertools.combinations(sorted(running.NAMES), 2):
        assert pair(spark, running.NAMES[x], running.NAMES[y], "edit") == pytest.approx(got[(x, y)]["s__name__edit"], abs=0.0051)
        assert pair(spark, running.NAMES[x], running.NAMES[y], "gram2") == pytest.approx(got[(x, y)]["s__name__gram2"], abs=0.0051)


def test_similarity_edges(spark):
    for fn in ("edit", "jac_tok", "gram2", "gram3", "cos_tok", "cos_gram", "dice_tok", "dice_gram", "ovl_tok", "contain_tok", "jaro_winkler"):
        assert pair(spark, None, "a", fn) is None and pair(spark, "", None, fn) is None and pair(spark, "", "", fn) == 1.0
        for a, b in (("a", "b"), ("", "abc"), ("same", "same"), ("é ß", "é s"), ("a", "ab cd ab")):
            s, back = pair(spark, a, b, fn), pair(spark, b, a, fn)
            assert 0 <= s <= 1 and (s == back or fn == "contain_tok") and (a != b or s == 1)
    assert sim.jaro_winkler("MARTHA", "MARHTA") == pytest.approx(0.9611, abs=1e-4)


def test_within_edit_equals_score(spark):
    rng = random.Random(2)
    rows = [("".join(rng.choice("abc") for _ in range(rng.randint(0, 9))), "".join(rng.choice("abc") for _ in range(rng.randint(0, 9)))) for _ in range(300)]
    frame = spark.createDataFrame(rows, "a string, b string")
    for theta in (0.0, 0.3, 0.5, 0.75, 1.0):
        bad = frame.where(sim.within_edit(F.col("a"), F.col("b"), theta) != (sim.sim_edit(F.col("a"), F.col("b")) >= theta)).count()
        assert bad == 0


# --- rules ---


def test_rules_parse_print_and_bind():
    rules = parse_rules("name ~ {edit,gram2} in [0,1] & tel =\nn2: addr ~ {gram2} & mail jac_tok >= 0.5")
    assert [t.tid for t in rules.open_tests] == ["name", "n2"]
    assert RuleSet.from_json(rules.to_json()) == rules and parse_rules(str(rules)) == rules
    bound = rules.bind({"name": ("edit", 0.1 + 0.2), "n2": ("gram2", 1.0)})
    assert not bound.open_tests and RuleSet.from_json(bound.to_json()) == bound
    assert is_instance(BoundTest("name", "edit", 0.3), rules.open_tests[0]) and not is_instance(BoundTest("name", "jac_tok", 0.3), rules.open_tests[0])
    assert tightest(rules).bound_tests[0] == BoundTest("name", "edit", 1.0)
    for bad in ("name ?", "name ~ {nothing}", ""):
        with pytest.raises((ValueError, KeyError)):
            parse_rules(bad)
    with pytest.raises(ValueError):
        rules.bind({"name": ("jac_tok", 0.5)})
    with pytest.raises(ValueError):
        OpenTest("t", "a", ("edit",), 1.0, 0.0)


def test_suggested_rules_use_near_keys(spark, tiny):
    rules = suggest_rules(dirty.dirty_parts(spark, tiny), ["title", "brand"], ratio=0.6)
    assert [t.attr for t in rules.open_tests] == ["title"]


# --- running example ---


def test_twelve_nine_four(spark):
    scores = running.scores(spark)
    cands = candidates.candidate_tests(scores, TESTS)
    after = prune.threshold_fast(cands)
    kept = keys(prune.function_fast(scores, TESTS, after))
    assert cands.count() == 12 and after.count() == 9
    assert kept == {("name", "edit", 0.9), ("name", "edit", 0.8), ("name", "edit", 0.7), ("name", "gram2", 0.09)}
    assert keys(prune.dominance_skyline(scores, TESTS, cands)) == kept


def test_running_example_searches(spark):
    scores = running.scores(spark)
    for what, value in ((objective.FMeasure(), 2 / 3), (objective.LinearGain(0.5), 2.5)):
        for how in search.SEARCHES:
            fitted, found = model.fit_scores(scores, running.RULES, what, how)
            assert fitted.assignment == {"name": ("edit", 0.7)} and found.value == pytest.approx(value), how
    kept = signature.collect_kept(prune.prune(scores, TESTS), TESTS)
    sig = signature.open_signatures(scores, kept, running.RULES)
    assert set(search.neighbours(sig, "name", ("edit", 0.7))) == {("edit", 0.8), ("gram2", 0.09)}


# --- elimination on random frames ---


@pytest.mark.parametrize("seed", range(6))
def test_fast_equals_naive_equals_skyline(spark, seed):
    scores = random_scores(spark, random.Random(seed)).persist()
    tests = [OpenTest("t", "x", FNAMES, 0.0, 1.0)]
    cands = candidates.candidate_tests(scores, tests).persist()
    fast_t = prune.threshold_fast(cands).persist()
    assert keys(fast_t) == keys(prune.threshold_naive(scores, tests, cands))
    fast = keys(prune.function_fast(scores, tests, fast_t))
    assert fast == keys(prune.function_naive(scores, tests, fast_t)) == keys(prune.dominance_skyline(scores, tests, cands))
    assert fast == keys(prune.prune(scores, tests, order="ft"))
    for limit in (0, 10_000):
        kept = prune.eliminate(scores, tests, limit)
        assert {(tid, fn, x) for tid, by_fn in kept.items() for fn, thetas in by_fn.items() for x in thetas} == fast


def most_rows(frame):
    """The most rows that one node of the plan gave when the frame was collected."""

    def walk(node):
        name = node.getClass().getSimpleName()
        if name == "AdaptiveSparkPlanExec":
            return walk(node.executedPlan())
        if name.endswith("QueryStageExec"):
            return walk(node.plan())
        own = node.metrics().get("numOutputRows")
        return max([own.get().value() if own.isDefined() else 0, *(walk(node.children().apply(i)) for i in range(node.children().size()))])

    frame.collect()
    return walk(frame._jdf.queryExecution().executedPlan())


def many_pairs(spark):
    """2000 pairs over 20 scores of each function, two of them of positives alone, and their candidates."""
    rows = [(i, i + 1, i * 7 % 13 < 6 or i % 20 in (3, 4), i % 20 / 20, i * i % 20 / 20, i // 3 % 20 / 20) for i in range(2000)]
    scores = spark.createDataFrame(rows, "lid long, rid long, label boolean, s__x__edit double, s__x__gram2 double, s__x__jac_tok double")
    tests = [OpenTest("t", "x", FNAMES, 0.0, 1.0)]
    return scores, tests, candidates.candidate_tests(scores, tests).localCheckpoint()


def test_plain_threshold_elimination_has_no_row_for_two_thresholds_and_a_pair(spark):
    scores, tests, cands = many_pairs(spark)
    assert most_rows(prune.threshold_naive(scores, tests, cands)) <= 3 * 2000


@pytest.mark.parametrize("step", [prune.function_naive, prune.dominance_skyline])
def test_plain_elimination_has_no_row_for_two_candidates_and_a_pair(spark, step):
    scores, tests, cands = many_pairs(spark)
    assert most_rows(step(scores, tests, cands)) <= 9 * 2000


@pytest.mark.parametrize("labels", ["none positive", "none negative", "none"])
def test_elimination_without_positives_or_negatives(spark, labels):
    rows = [] if labels == "none" else [(i, i + 9, labels == "none negative", i / 5, 1 - i / 5, None) for i in range(5)]
    scores = spark.createDataFrame(rows, "lid long, rid long, label boolean, s__x__edit double, s__x__gram2 double, s__x__jac_tok double")
    tests = [OpenTest("t", "x", FNAMES, 0.0, 1.0)]
    kept = keys(prune.prune(scores, tests))
    assert {(tid, fn, x) for tid, by_fn in prune.eliminate(scores, tests).items() for fn, xs in by_fn.items() for x in xs} == kept
    assert kept == keys(prune.prune(scores, tests, method="naive")) and kept
    _, found = model.fit_scores(scores, RuleSet((MatchRule(tuple(tests)),)))
    assert 0 <= found.value <= 1


# --- signatures and searches ---


def two_rules():
    t, u = OpenTest("t", "x", ("edit", "gram2")), OpenTest("u", "x", ("jac_tok",))
    return RuleSet((MatchRule((t, u)), MatchRule((t, BoundTest("x", "jac_tok", 0.9))), MatchRule((u, BoundTest("x", "edit", 0.95)))))


@pytest.mark.parametrize("votes", [1, 2])
def test_signature_counts_equal_direct_counts(spark, votes):
    rules = RuleSet(two_rules().rules, votes)
    scores = random_scores(spark, random.Random(11), 60).persist()
    kept = signature.collect_kept(candidates.candidate_tests(scores, rules.open_tests), rules.open_tests)
    local, remote = signature.open_signatures(scores, kept, rules), signature.open_signatures(scores, kept, rules, 0)
    rng = random.Random(1)
    for _ in range(4):
        now = {tid: rng.choice(local.candidates(tid)) for tid in local.tests}
        row = model.confusion(scores, rules.bind(now)).first()
        assert local.evaluate(now) == remote.evaluate(now) == (row["tp"], row["fp"])
        here, there = local.swaps(now), remote.swaps(now)
        assert sorted(map(repr, here)) == sorted(map(repr, there))
        for s in rng.sample(here, 6):
            assert local.evaluate(now | {s.tid: (s.fn, s.theta)}) == (s.tp, s.fp)
        one = dict(list(now.items())[:1])
        a, b = local.alone(["u"], one), remote.alone(["u"], one)
        assert sorted(map(repr, a[0])) == sorted(map(repr, b[0])) and a[1] == b[1]


@pytest.mark.parametrize("seed", range(3))
def test_elimination_keeps_the_optimum(spark, seed):
    rules = two_rules()
    scores = random_scores(spark, random.Random(seed + 50), 40).persist()
    every = signature.open_signatures(scores, signature.collect_kept(candidates.candidate_tests(scores, rules.open_tests), rules.open_tests), rules)
    kept = signature.open_signatures(scores, signature.collect_kept(prune.prune(scores, rules.open_tests), rules.open_tests), rules)
    for what in (objective.FMeasure(), objective.FMeasure(2), objective.LinearGain(0.5), objective.WeightedHarmonic(0.3), objective.RecallAtPrecision(0.6)):
        best = search.exhaustive(every, what).value
        assert search.exhaustive(kept, what).value == pytest.approx(best)
        for how in ("greedy", "ascent", "ascent_seq", "climb"):
            found = search.search(how, kept, what)
            assert found.value <= best + 1e-12
            if how == "climb":
                values = [v for *_, v in found.trace]
                assert all(x <= y + 1e-12 for x, y in zip(values, values[1:], strict=False))
                assert all(float(what(s.tp, s.fp, *kept.totals)) <= found.value + 1e-12 for s in kept.swaps(found.assignment))


def test_objectives():
    for what in (objective.FMeasure(), objective.FMeasure(0.5), objective.WeightedHarmonic(0.7), objective.LinearGain(2), objective.RecallAtPrecision(0.9)):
        objective.assert_monotone(what)
    with pytest.raises(ValueError):
        objective.assert_monotone(objective.Custom(lambda tp, fp, p, n: fp - tp))
    assert float(objective.FMeasure()(3, 1, 5, 9)) == pytest.approx(2 / 3)
    assert float(objective.FMeasure()(0, 0, 0, 0)) == 0


def test_objective_columns_equal_numbers(spark):
    frame = spark.createDataFrame([(tp, fp, 7, 9) for tp in range(8) for fp in range(10)], "tp long, fp long, p long, n long")
    for what in (objective.FMeasure(), objective.FMeasure(2.0), objective.WeightedHarmonic(0.3), objective.LinearGain(0.5), objective.RecallAtPrecision(0.6)):
        for r in frame.select("*", what.column(*map(F.col, ("tp", "fp", "p", "n"))).alias("v")).collect():
            assert r["v"] == pytest.approx(float(what(r["tp"], r["fp"], 7, 9)))


# --- models, missing values, baselines ---


def test_missing_policies(spark):
    rows = [(1, 2, True, None, 1.0), (1, 3, True, 0.9, 1.0), (2, 3, False, 0.2, 0.0), (3, 4, False, None, None)]
    scores = spark.createDataFrame(rows, "lid long, rid long, label boolean, s__a__edit double, s__b__eq double")
    rules = parse_rules("a ~ {edit} & b =")
    assert model.fit_scores(scores, rules)[1].value == pytest.approx(2 / 3)
    assert model.fit_scores(scores, rules, missing="pass")[1].value == pytest.approx(0.8)
    assert model.fit_scores(scores, rules, missing="constant", constant=0.9)[1].value == pytest.approx(1.0)
    bound = parse_rules("a edit >= 0.5 & b =")
    counts = lambda mode: tuple(model.confusion(scores, bound, mode).first())[:2]
    assert counts("fail") == (1, 0) and counts("pass") == (2, 1) and counts("drop_test") == (2, 0)


def test_model_round_trip_and_fit(spark, tiny, tmp_path):
    df, pairs = examples.parts(spark, tiny)
    fitted = model.fit(df, pairs, queries.PARTS_RULES)
    model.save_model(fitted, spark, f"file://{tmp_path}/model")
    again = model.load_model(spark, f"file://{tmp_path}/model")
    assert again.bound == fitted.bound and json.loads(again.to_json()) == json.loads(fitted.to_json())
    exact = model.measures(model.confusion(evaluate.scored(df, pairs, queries.PARTS_RULES), baselines.all_exact(queries.PARTS_RULES))).first()["f"]
    assert fitted.value > exact + 0.1


def test_no_fold_leaks(spark, tiny):
    df, pairs = examples.people(spark, tiny)
    scores = tables.settled(scoring.score_pairs(pairs, df, queries.PEOPLE_RULES))
    fold = examples.fold_of(3)
    flipped = scores.withColumn("label", F.when(fold == 0, ~F.col("label")).otherwise(F.col("label")))
    a, b = (model.fit_scores(s.where(fold != 0), queries.PEOPLE_RULES)[0].assignment for s in (scores, flipped))
    assert a == b


def test_learned_baselines(spark, tiny):
    df, pairs = examples.parts(spark, tiny)
    scores = tables.settled(evaluate.scored(df, pairs, queries.PARTS_RULES))
    tree = baselines.fit_tree(scores, queries.PARTS_RULES.scores, min_precision=0.9)
    assert 1 <= len(tree.rules) <= 4 and all(len(r.tests) <= 2 for r in tree.rules)
    m = evaluate.evaluate(scores, tree)
    assert m["f"] > 0.8 and m["precision"] > 0.75
    assert evaluate.evaluate(scores, baselines.fit_svm(scores, queries.PARTS_RULES.scores))["f"] > 0.8
    assert evaluate.evaluate(scores, baselines.fit_dtree(scores, queries.PARTS_RULES.scores))["f"] > 0.8


def test_cross_validation_counts_every_pair_once(spark, tiny):
    df, pairs = examples.people(spark, tiny)
    scores = tables.settled(evaluate.scored(df, pairs, queries.PEOPLE_RULES))
    rows = evaluate.cross_validate(scores, queries.PEOPLE_RULES, ["all_exact", "climb"], [3], "people").collect()
    assert len(rows) == 6
    for name in ("all_exact", "climb"):
        assert sum(r["n_pos"] + r["n_neg"] for r in rows if r["method"] == name) == scores.count()


def test_blow_up_and_refusals(spark):
    kept = {"a": {"edit": [0.1, 0.2], "gram2": [0.3]}, "b": {"edit": [0.5] * 4}}
    assert search.n_combinations(kept) == 12
    with pytest.raises(ValueError):
        examples.all_pairs(spark.range(100).withColumnRenamed("id", "rid"), 50)


def test_one_test_of_many_scores_needs_no_candidates_on_the_driver(spark, monkeypatch):
    rng = random.Random(11)
    rows = [(i, i + 1, rng.random() < 0.4, rng.choice([None, rng.random(), 0.5, 0.9]), rng.random()) for i in range(400)]
    scores = spark.createDataFrame(rows, "lid long, rid long, label boolean, s__name__edit double, s__name__gram2 double")
    for text in ("name ~ {edit,gram2}", "name ~ {edit} in [0.2,0.8]"):
        for what in (objective.FMeasure(), objective.LinearGain(0.5)):
            small = model.fit_scores(scores, parse_rules(text), what)[1]
            with monkeypatch.context() as m:
                m.setattr(model, "eliminate", None)
                large = model.fit_scores(scores, parse_rules(text), what, local_rows=50)[1]
            assert large.assignment == small.assignment and abs(large.value - small.value) < 1e-12


# --- joins ---


@pytest.mark.parametrize("theta", [0.3, 0.5, 0.7, 0.9, 1.0])
def test_filter_joins_equal_nested_loop(spark, theta):
    rng = random.Random(int(theta * 10))
    word = lambda: "".join(rng.choice("abcd") for _ in range(rng.randint(1, 4)))
    rows = [(i, rng.choice([None, "", "a", " ".join(word() for _ in range(rng.randint(1, 4)))]) if i % 5 == 0 else " ".join(word() for _ in range(rng.randint(1, 4))), rng.choice(["p", "q", None]), rng.choice([0.0, -3.0, 1.0, 1.1, 2.0, None, 100.0])) for i in range(90)]
    df = spark.createDataFrame(rows, "rid long, name string, code string, size double").persist()
    for fn, strategy in (("jac_tok", "set"), ("cos_gram", "set"), ("dice_tok", "set"), ("gram2", "set"), ("edit", "edit")):
        rules = RuleSet((MatchRule((BoundTest("name", fn, theta),)), MatchRule((BoundTest("name", fn, theta), BoundTest("code", "eq")))))
        got = lambda s: sorted(map(str, execute.match(df, rules, s).collect()))  # noqa: E731, B023
        assert got(strategy) == got("nested"), fn
    rules = RuleSet((MatchRule((BoundTest("size", "num_rel", theta),)),))
    assert sorted(map(str, execute.match(df, rules, "numeric").collect())) == sorted(map(str, execute.match(df, rules, "nested").collect()))


@pytest.mark.parametrize("fn", ["jac_tok", "cos_tok", "dice_tok"])
def test_texts_of_common_tokens_are_no_candidates(spark, fn):
    rng = random.Random(6)
    texts = [" ".join(rng.sample([f"w{j}" for j in range(60)], 30)) for _ in range(120)]
    texts += [" ".join(t.split()[2:] + ["other", "words"]) for t in texts[:10]] + ["", " "]
    df = spark.createDataFrame(list(enumerate(texts)), "rid long, name string").persist()
    rule = MatchRule((BoundTest("name", fn, 0.8),))
    near = {tuple(r) for r in execute.candidate_pairs(df, execute.plan_rule(0, rule, "set")).collect()}
    alike = {(r["lid"], r["rid"]) for r in execute.match(df, RuleSet((rule,)), "nested").collect()}
    assert len(alike) > 10 and alike <= near and len(near) < 100


@pytest.mark.parametrize("missing", ["pass", "drop_test", "constant"])
def test_missing_values_need_no_nested_loop(spark, missing):
    rng = random.Random(8)
    maybe = lambda x: None if rng.random() < 0.3 else x
    rows = [(i, maybe(rng.choice(["ab cd", "ab ce", "zz", ""])), maybe(rng.choice("pq")), maybe(rng.choice([0.0, -3.0, 1.0, 1.1, 2.0]))) for i in range(60)]
    df = spark.createDataFrame(rows, "rid long, name string, code string, size double").persist()
    rules = parse_rules("name edit >= 0.7 & code =\nname gram2 >= 0.5 & size num_rel >= 0.9\ncode = & size num_rel >= 0.9")
    for right in (None, df.where("rid % 3 = 0")):
        got = lambda **how: sorted(map(str, execute.match(df, rules, right=right, missing=missing, **how).collect()))  # noqa: B023, E731
        whole = got(strategy="nested")
        assert got(max_pairs=10) == whole and len(whole) > 100


@pytest.mark.parametrize("theta", [0.5, 0.6, 0.75, 0.83, 0.9])
def test_short_texts_of_common_grams_meet_by_deletions(spark, theta):
    rng = random.Random(3)
    syllable = lambda: rng.choice(["ka", "lo", "ko", "la"])
    rows = [(i, "".join(syllable() for _ in range(rng.randint(1, 8))) + rng.choice(["", "x"]), rng.choice(["p", None])) for i in range(150)] + [(900, "", "p"), (901, "k", "p"), (902, None, "p")]
    df = spark.createDataFrame(rows, "rid long, name string, code string").persist()
    for rules in (parse_rules(f"name edit >= {theta}"), parse_rules(f"name edit >= {theta} & code =")):
        for right in (None, df.where("rid % 3 = 0")):
            got = lambda s: sorted(map(str, execute.match(df, rules, s, right=right).collect()))  # noqa: B023, E731
            assert got("edit") == got("nested")
    task = execute.plan_rule(0, parse_rules("name edit >= 0.9").rules[0], "edit")
    assert execute.candidate_pairs(df, task).count() < 100  # by grams 537


def test_a_rule_holds_for_given_pairs(spark, tiny):
    df = queries.dirty.dirty_parts(spark, tiny)
    model, title = parse_rules("model edit >= 0.75 & brand ="), parse_rules("title edit >= 0.7 & size =")
    given = execute.match(df, model).select("lid", "rid")
    assert sorted(execute.holding(given, df, title).collect()) == sorted(given.join(execute.match(df, title), ["lid", "rid"]).select("lid", "rid").collect())
    # The many pairs of one size are not made for the two results.
    for name in ("lost_pairs_except", "agreed_pairs_intersect"):
        assert "levenshtein(e0" not in (plan := queries.queries()[name](spark, tiny)._jdf.queryExecution().optimizedPlan().toString()) and "size" in plan


def test_two_relations(spark):
    left = spark.createDataFrame([(1, "ab cd", "x"), (2, "zz", "x")], "rid long, name string, code string")
    right = spark.createDataFrame([(1, "cd ab", "x"), (7, "ab ef", "y")], "rid long, name string, code string")
    found = execute.match(left, parse_rules("name jac_tok >= 0.9 & code ="), right=right).collect()
    assert [(r["lid"], r["rid"]) for r in found] == [(1, 1)]


# --- examples and sources ---


def test_copied_documents_equal_brute_force(spark, tmp_path):
    rng = random.Random(4)
    base = [[f"w{rng.randrange(500)}" for _ in range(n)] for n in (3, 6, 12, 20, 20, 64, 200)]
    texts = [None, "", " ", "Two words", "two  WORDS", "two words more"]
    for words in base:
        for edits in (0, 0, 1, 2, 5):
            now = list(words)
            for _ in range(edits):
                now[rng.randrange(len(now))] = f"x{rng.randrange(9)}"
            texts.append(" ".join(now))
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"file://{tmp_path}/documents.parquet")
    words = {i: t.lower().split() for i, t in enumerate(texts) if t is not None}
    sets = {i: {" ".join(w[j : j + 5]) for j in range(max(1, len(w) - 4))} for i, w in words.items()}
    expected = {(i, j) for i in sets for j in sets if i < j and 2 * len(sets[i] & sets[j]) >= len(sets[i] | sets[j])}
    found = [tuple(r) for r in examples.copied_documents(spark, f"file://{tmp_path}").collect()]
    assert set(found) == expected and len(found) == len(expected) > 20


def test_canopies_of_frequent_tokens(spark):
    titles = [f"often usual {'rare' if i % 3 else 'seldom'} w{i % 7}" for i in range(60)]
    df = spark.createDataFrame(list(enumerate(titles)), "rid long, title string")
    sets = [set(t.split()) for t in titles]
    expected = {(i, j) for i in range(60) for j in range(i + 1, 60) if len(sets[i] & sets[j]) >= 0.6 * len(sets[i] | sets[j])}
    found = [tuple(r) for r in examples.canopy_pairs(df, "title").collect()]
    assert set(found) == expected and len(found) == len(expected) > 20


def test_example_checks(spark):
    df = spark.createDataFrame([(i,) for i in range(5)], "rid long")
    bad = spark.createDataFrame([(0, 1, True), (1, 0, True), (0, 1, False), (2, 2, True), (3, 9, False), (1, 2, None)], "lid long, rid long, label boolean")
    row = examples.check_examples(bad, df).first()
    assert (row["n"], row["n_null"], row["n_self"], row["n_flipped"], row["n_duplicate"], row["n_both"], row["n_unknown"]) == (6, 1, 1, 1, 1, 1, 1)
    with pytest.raises(ValueError):
        examples.require_clean(bad, df)


def test_example_files(spark, tmp_path):
    rows = spark.createDataFrame([(1, 2, True), (1, 3, False)], "lid long, rid long, label boolean")
    rows.write.csv(f"file://{tmp_path}/c", header=True)
    rows.write.json(f"file://{tmp_path}/j")
    rows.write.parquet(f"file://{tmp_path}/p")
    for fmt, name in (("csv", "c"), ("json", "j"), ("parquet", "p")):
        assert sorted(map(tuple, examples_of(spark, f"file://{tmp_path}/{name}", fmt))) == [(1, 2, True), (1, 3, False)]


def examples_of(spark, path, fmt):
    return tables.read_examples(spark, path, fmt).collect()


def test_elimination_plan_is_distributed(spark, tiny):
    df, pairs = examples.parts(spark, tiny)
    scores = scoring.score_pairs(pairs, df, queries.PARTS_RULES)
    plan = candidates.candidate_tests(scores, queries.PARTS_RULES.open_tests)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "partial_count_if" in plan.replace("partial_count(", "partial_count_if(") and "Python" not in plan


def test_log_of_brute_force_size():
    assert math.log10(50**12) == pytest.approx(12 * math.log10(50)) and np.isfinite(math.log10(50**12))


def test_packed_prefixes_and_slices_lose_no_pair(spark):
    import random

    import numpy as np

    from ruletune.operators import setjoin

    rng, share = random.Random(8), 0.5
    base = [[rng.getrandbits(64) for _ in range(n)] for n in (1, 2, 7, 40, 41, 90, 300)]
    sets = [np.array(sorted(set(b[: len(b) - k] + [rng.getrandbits(64) for _ in range(k)])), dtype=np.uint64).view(np.int64) for b in base for k in range(0, len(b), max(1, len(b) // 9))]
    prints = np.arange(len(sets))
    rows = setjoin.pack(prints, sets, share, setjoin.Order(np.array(base[3][:5], dtype=np.uint64).view(np.int64)), 6)
    packed = spark.createDataFrame(list(zip(*rows, strict=True)), setjoin.PACKED)
    met = {}
    for r in setjoin.shared_hashes(packed).collect():
        met.setdefault(r["t"], []).append(r)
    least = lambda n, m: share / (1 + share) * (n + m) - 1e-9
    near = {(x["fp"], y["fp"]) for found in met.values() for x in found for y in found if x["fp"] < y["fp"] and min(x["n"] - x["at"], y["n"] - y["at"]) >= least(x["n"], y["n"])}
    whole = [set(s.tolist()) for s in sets]
    alike = {(i, j) for i in range(len(sets)) for j in range(i + 1, len(sets)) if len(whole[i] & whole[j]) >= share * len(whole[i] | whole[j]) and whole[i] != whole[j]}
    assert len(alike) >= 20 and alike <= near
    cut = [set(setjoin.slice_of(s, share).tolist()) for s in sets]
    assert all(len(cut[i] & cut[j]) + min(len(whole[i]) - len(cut[i]), len(whole[j]) - len(cut[j])) >= least(len(whole[i]), len(whole[j])) for i, j in alike)
    assert sum(len(x) for row in rows[1:] for x in row) < 24 * sum(len(s) for s in sets)


def test_equi_strategy_looks_at_edits_inside_the_join(spark):
    """One key: no row for each two of its records; texts of no, one and repeated characters among them."""
    rng = random.Random(5)
    texts = ["", "a", "aaaa", "aaab", "é", "ée", *("".join(rng.choices("abcdef0123", k=rng.randint(6, 9))) for _ in range(294))]
    texts += [x[:2] + x[3:] for x in texts[6:60]]
    df = spark.createDataFrame([(i, x, "k", 7) for i, x in enumerate(texts)] + [(900, None, "k", 7), (901, "a", None, 7)], "rid long, model string, brand string, size int")
    rules = parse_rules("model edit >= 0.6 & brand = & size =")
    found = execute.match(df, rules, "equi")
    rows = most_rows(found)
    got = {(r["lid"], r["rid"]) for r in found.collect()}
    assert got == {(r["lid"], r["rid"]) for r in execute.match(df, rules, "nested").collect()} and len(got) > 50
    assert rows <= 4 * len(texts) + len(got)


@pytest.mark.parametrize("name", ["parts_scores", "hardest_negatives_topk", "match_equi", "lost_pairs_except"])
def test_records_are_not_broadcast_by_the_size_of_their_file(spark, tiny, name):
    import re

    plan = queries.queries()[name](spark, tiny)._jdf.queryExecution().optimizedPlan().toString()
    joins = re.findall(r"Join Inner, \(+(?:rid|lid|eid|x0)#.*", plan)
    assert joins and all("strategy=merge" in j for j in joins), joins


@pytest.mark.parametrize("name", ["cv_climb", "cv_greedy", "parts_prune_report"])
def test_stored_scores_come_from_merge_joins(spark, tiny, name, monkeypatch):
    import re

    class Stored(Exception):
        pass

    def stored(df):
        raise Stored(df._jdf.queryExecution().optimizedPlan().toString())

    monkeypatch.setattr(tables, "settled", stored)
    with pytest.raises(Stored) as told:
        queries.queries()[name](spark, tiny)
    joins = re.findall(r"Join Inner, .*", str(told.value))
    assert joins and all("strategy=merge" in j for j in joins), joins
