"""The catalogue: methods, variants, baselines, measures, workloads and table operators as queries over the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import similarity as sim
from .functions import tables as table_functions
from .operators import baselines, candidates, clusters, execute, prune, relational, scoring, signature
from .plans import evaluate, model, objective, search
from .plans.rules import BoundTest, MatchRule, RuleSet, parse_rules, score_name
from .sources import dirty, examples, running, tables
from .streaming import match as streams

Query = Callable[[SparkSession, str], DataFrame]

PARTS_RULES = parse_rules("""
    model ~ {edit,gram2} & brand =
    title ~ {edit,jac_tok,cos_tok,gram2} & size =
    model ~ {edit,gram2} & title ~ {edit,jac_tok,cos_tok,gram2}
""")
PEOPLE_RULES = parse_rules("""
    name ~ {edit,gram2} & tel =
    email = & addr ~ {edit,gram2}
    name ~ {edit,gram2} & addr ~ {edit,gram2} & gender =
""")
DOCS_RULES = parse_rules("""
    head ~ {edit,jac_tok,gram2} & lang =
    tail ~ {edit,gram2} & n_chars ~ {num_rel}
""")
RULES = {"parts": PARTS_RULES, "people": PEOPLE_RULES, "docs": DOCS_RULES}
EXAMPLES = {"parts": examples.parts, "people": examples.people, "docs": examples.documents}

#: Bound rules that the matching queries run.
PARTS_BOUND = parse_rules("model edit >= 0.75 & brand =\n title edit >= 0.7 & size =")
PEOPLE_BOUND = parse_rules("name edit >= 0.8 & tel =\n email = & addr gram2 >= 0.7\n name gram2 >= 0.6 & addr edit >= 0.8 & gender =")
DOCS_BOUND = parse_rules("head jac_tok >= 0.6 & lang =\n tail edit >= 0.8 & n_chars num_rel >= 0.9")


def scored(spark: SparkSession, sf_dir: str, data: str, exact: bool = False) -> DataFrame:
    df, pairs = EXAMPLES[data](spark, sf_dir)
    return evaluate.scored(df, pairs, RULES[data]) if exact else scoring.score_pairs(pairs, df, RULES[data])


def settled_scores(spark: SparkSession, sf_dir: str, data: str, exact: bool = False) -> DataFrame:
    """Scores that several jobs of one query read: computed once, in the shared folder."""
    return tables.settled(scored(spark, sf_dir, data, exact))


def name_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The people's examples with the scores of their names alone."""
    df, pairs = EXAMPLES["people"](spark, sf_dir)
    return scoring.score_pairs(pairs, df, running.RULES)


def _cands(df: DataFrame) -> DataFrame:
    return df.select("tid", "fn", "theta", "rk", "n_pos", "n_neg", "cov_pos", "cov_neg")


def _keys(df: DataFrame) -> DataFrame:
    return df.select("tid", "fn", "theta")


# --- running example ---------------------------------------------------------------------------------------------


def _wx() -> dict[str, Query]:
    """Each step of the elimination on one test: names of people, and of the small printed example where it is the end result."""
    tests = running.RULES.open_tests
    kept = lambda s: prune.prune(running.scores(s), tests)

    def staged(step: Callable[[DataFrame, DataFrame], DataFrame]) -> Query:
        def run(s: SparkSession, d: str) -> DataFrame:
            scores = tables.settled(name_scores(s, d))
            return step(scores, candidates.candidate_tests(scores, tests))

        return run

    def quality(what: objective.Objective) -> Query:
        def valued(scores: DataFrame, cands: DataFrame) -> DataFrame:
            total = F.broadcast(scores.agg(F.count_if("label").alias("all_pos"), F.count_if(~F.col("label")).alias("all_neg")))
            value = what.column(F.col("cov_pos"), F.col("cov_neg"), F.col("all_pos"), F.col("all_neg"))
            return cands.crossJoin(total).select("tid", "fn", "theta", F.col("cov_pos").alias("tp"), F.col("cov_neg").alias("fp"), value.alias("value"))

        return staged(valued)

    return {
        "wx_scores": lambda s, d: scoring.scores_long(name_scores(s, d), tests, ("lid", "rid", "label")),
        "wx_candidates": staged(lambda scores, c: _cands(c)),
        "wx_buckets": staged(lambda scores, c: candidates.bucket_lists(scores, tests, _keys(c)).select("tid", "fn", "theta", F.concat_ws(",", "pos").alias("pos"), F.concat_ws(",", "neg").alias("neg"))),
        "wx_prune_threshold": staged(lambda scores, c: _keys(prune.threshold_fast(c))),
        "wx_prune_threshold_naive": staged(lambda scores, c: _keys(prune.threshold_naive(scores, tests, c))),
        "wx_prune_function": lambda s, d: _keys(prune.function_fast(running.scores(s), tests, prune.threshold_fast(candidates.candidate_tests(running.scores(s), tests)))),
        "wx_prune_function_naive": staged(lambda scores, c: _keys(prune.function_naive(scores, tests, tables.settled(prune.threshold_fast(c))))),
        "wx_kept": lambda s, d: _keys(kept(s)),
        "wx_kept_function_first": lambda s, d: _keys(prune.prune(running.scores(s), tests, order="ft")),
        "wx_skyline": staged(lambda scores, c: _keys(prune.dominance_skyline(scores, tests, c))),
        "wx_quality_linear": quality(objective.LinearGain(0.5)),
        "wx_quality_f": quality(objective.FMeasure()),
    }


# --- similarity functions ----------------------------------------------------------------------------------------


def _next_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each part beside the one with the next key: names (with types) and prices."""
    part = tables.load(spark, sf_dir, "part").select(F.col("p_partkey").alias("lid"), F.concat_ws(" ", "p_name", F.lower("p_type")).alias("a"), F.col("p_retailprice").alias("x"))
    return part.join(part.select((F.col("lid") - 1).alias("lid"), F.col("a").alias("b"), F.col("x").alias("y")), "lid")


def _next_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = tables.load(spark, sf_dir, "documents").select(F.col("doc_id").alias("lid"), sim.tok(F.lower("text")).alias("a"))
    return docs.join(docs.select((F.col("lid") - 1).alias("lid"), F.col("a").alias("b")), "lid")


def _doc_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document beside one benchmark item, by the id's remainder of the number of items."""
    docs = tables.load(spark, sf_dir, "documents").select(F.col("doc_id").alias("lid"), sim.tok(F.lower("text")).alias("b"))
    items = tables.load(spark, sf_dir, "benchmark").select(F.col("item_id").alias("rid"), sim.tok(F.lower("text")).alias("a"))
    n = items.agg(F.count("*").alias("n"))
    return docs.crossJoin(F.broadcast(n)).withColumn("rid", F.col("lid") % F.col("n")).join(items, "rid")


def _next_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    window = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return tables.load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("lid"), F.to_date("o_orderdate").alias("a"), F.to_date(F.lead("o_orderdate").over(window)).alias("b")).where("b IS NOT NULL")


def _next_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = tables.load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("lid"), F.col("embedding").alias("a"), F.col("label").alias("la"))
    return rows.join(rows.select((F.col("lid") - 1).alias("lid"), F.col("a").alias("b"), F.col("la").alias("lb")), "lid")


def _sims() -> dict[str, Query]:
    a, b = (lambda: F.col("a")), (lambda: F.col("b"))
    on = lambda frame, score: lambda s, d: frame(s, d).select("lid", score(a(), b()).alias("score"))

    def gram(x, y):
        return sim.sim_jaccard(sim.qgrams(x), sim.qgrams(y))

    def sql(s: SparkSession, d: str) -> DataFrame:
        sim.register_sql(s)
        _next_parts(s, d).createOrReplaceTempView("next_parts")
        return s.sql("SELECT lid, sim_edit(a, b) AS edit, sim_jaccard(tok(a), tok(b)) AS jac, sim_dice(qgrams(a, 2), qgrams(b, 2)) AS dice FROM next_parts")

    def gram_rows(s: SparkSession, d: str) -> DataFrame:
        table_functions.register_table_functions(s)
        tables.register_views(s, d, ["part"])
        return s.sql("SELECT gram, count(*) AS n FROM part, LATERAL qgram_rows(p_name, 2) GROUP BY gram")

    def candidate_rows(s: SparkSession, d: str) -> DataFrame:
        table_functions.register_table_functions(s)
        name_scores(s, d).createOrReplaceTempView("wx_pairs")
        return s.sql("SELECT theta, rk FROM (SELECT collect_set(s__name__edit) AS x FROM wx_pairs WHERE label), LATERAL candidate_rows(x, 0D, 1D)")

    return {
        "udtf_gram_rows": gram_rows,
        "udtf_candidate_rows": candidate_rows,
        "sim_edit_parts": on(_next_parts, sim.sim_edit),
        "sim_within_edit_parts": lambda s, d: _next_parts(s, d).select("lid", sim.within_edit(a(), b(), 0.6).alias("within")),
        "sim_gram_parts": on(_next_parts, gram),
        "sim_dice_parts": on(_next_parts, lambda x, y: sim.sim_dice(sim.qgrams(x), sim.qgrams(y))),
        "sim_combined_parts": on(_next_parts, lambda x, y: sim.sim_combine([(sim.sim_edit(x, y), 2.0), (gram(x, y), 1.0)])),
        "sim_num_parts": lambda s, d: _next_parts(s, d).select("lid", sim.sim_num(F.col("x"), F.col("y")).alias("score")),
        "sim_jaro_parts": on(_next_parts, sim.sim_jaro),
        "sim_sql_functions": sql,
        "sim_jaccard_docs": on(_next_docs, sim.sim_jaccard),
        "sim_cosine_docs": on(_next_docs, sim.sim_cosine),
        "sim_overlap_docs": on(_next_docs, sim.sim_overlap),
        "sim_contain_bench": lambda s, d: _doc_items(s, d).select("lid", "rid", sim.sim_containment(a(), b()).alias("score")),
        "sim_date_orders": on(_next_orders, sim.sim_date),
        "sim_vec_embeddings": lambda s, d: _next_vectors(s, d).select("lid", F.round(sim.sim_vec(a(), b()), 9).alias("score")),
        "control_vectors": lambda s, d: _next_vectors(s, d).groupBy((F.col("la") == F.col("lb")).alias("same")).agg(F.count("*").alias("n"), F.count_if(sim.sim_vec(a(), b()) >= 0.55).alias("near")),
    }


# --- examples ----------------------------------------------------------------------------------------------------


def _examples() -> dict[str, Query]:
    def blocked(s: SparkSession, d: str) -> DataFrame:
        df = dirty.dirty_parts(s, d)
        return examples.blocking_recall(examples.block_pairs(df, [F.col("brand"), F.col("size")]), examples.positive_pairs(df))

    def sampled(s: SparkSession, d: str) -> DataFrame:
        df = dirty.dirty_parts(s, d)
        return examples.sample_negatives(examples.block_pairs(df, [F.col("brand"), F.col("size")]), examples.positive_pairs(df), 2, 5)

    def checked(s: SparkSession, d: str) -> DataFrame:
        df, pairs = examples.parts(s, d)
        return examples.check_examples(pairs, df)

    def canopy_recall(s: SparkSession, d: str) -> DataFrame:
        df = dirty.dirty_parts(s, d)
        return examples.blocking_recall(examples.canopy_pairs(df, "title"), examples.positive_pairs(df))

    def folds(s: SparkSession, d: str) -> DataFrame:
        return examples.parts(s, d)[1].groupBy(examples.fold_of(5).alias("fold"), "label").agg(F.count("*").alias("n"))

    return {
        "dirty_parts": dirty.dirty_parts,
        "dirty_people": dirty.dirty_people,
        "docs_keys": dirty.docs_keys,
        "pairs_positive": lambda s, d: examples.positive_pairs(dirty.dirty_parts(s, d)),
        "pairs_blocked": blocked,
        "pairs_sampled": sampled,
        "pairs_canopy": lambda s, d: examples.canopy_pairs(dirty.dirty_parts(s, d), "title"),
        "canopy_recall": canopy_recall,
        "pairs_copied_documents": examples.copied_documents,
        "parts_examples": lambda s, d: examples.parts(s, d)[1],
        "people_examples": lambda s, d: examples.people(s, d)[1],
        "docs_examples": lambda s, d: EXAMPLES["docs"](s, d)[1],
        "examples_check": checked,
        "folds": folds,
    }


# --- candidates and elimination ----------------------------------------------------------------------------------


def _elimination(data: str) -> dict[str, Query]:
    tests = RULES[data].open_tests

    def cands(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
        scores = settled_scores(s, d, data)
        return scores, candidates.candidate_tests(scores, tests)

    def staged(step: Callable[[DataFrame, DataFrame], DataFrame]) -> Query:
        def run(s: SparkSession, d: str) -> DataFrame:
            scores, found = cands(s, d)
            return _keys(step(scores, found))

        return run

    return {
        f"{data}_scores": lambda s, d: scoring.scores_long(scored(s, d, data), tests, ("lid", "rid", "label")),
        f"{data}_candidates": lambda s, d: _cands(candidates.candidate_tests(scored(s, d, data), tests)).select("tid", "fn", "theta", "rk"),
        f"{data}_buckets": lambda s, d: _cands(candidates.candidate_tests(scored(s, d, data), tests)),
        f"{data}_threshold_fast": staged(lambda scores, c: prune.threshold_fast(c)),
        f"{data}_threshold_naive": staged(lambda scores, c: prune.threshold_naive(scores, tests, c)),
        f"{data}_function_fast": staged(lambda scores, c: prune.function_fast(scores, tests, prune.threshold_fast(c))),
        f"{data}_function_naive": staged(lambda scores, c: prune.function_naive(scores, tests, tables.settled(prune.threshold_fast(c)))),
        f"{data}_prune_report": lambda s, d: prune.prune_report(settled_scores(s, d, data), tests),
    }


def _signatures(spark: SparkSession, sf_dir: str, data: str, local_rows: int = 200_000, scores: DataFrame | None = None):
    scores = settled_scores(spark, sf_dir, data) if scores is None else scores
    rules = RULES[data]
    return signature.open_signatures(scores, prune.eliminate(scores, rules.open_tests), rules, local_rows)


def _search_queries() -> dict[str, Query]:
    def found(how: str, data: str = "parts", what: objective.Objective | None = None, **options) -> Query:
        return lambda s, d: search.search(how, _signatures(s, d, data), what or objective.FMeasure(), **options).frame(s)

    def best_of_all(s: SparkSession, d: str) -> DataFrame:
        """The best value over all assignments, in one Spark job."""
        every = search.exhaustive_frame(_signatures(s, d, "people", 0), objective.FMeasure(), 3_000_000)
        return every.agg(F.max("value").alias("value"), F.count("*").alias("combinations"))

    def unpruned(s: SparkSession, d: str) -> DataFrame:
        """The same over all candidates of a coarse grid, to hold elimination against."""
        rules = RuleSet(PEOPLE_RULES.rules[:2])
        scores = settled_scores(s, d, "people")
        cands = candidates.candidate_tests(scores, rules.open_tests)
        sigs = signature.SparkSignatures(signature.build_signatures(scores, kept := signature.collect_kept(cands, rules.open_tests), rules), kept, rules)
        return search.exhaustive_frame(sigs, objective.FMeasure(), 3_000_000).agg(F.max("value").alias("value"), F.count("*").alias("combinations"))

    def pruned(s: SparkSession, d: str) -> DataFrame:
        rules = RuleSet(PEOPLE_RULES.rules[:2])
        scores = settled_scores(s, d, "people")
        kept = prune.eliminate(scores, rules.open_tests)
        sigs = signature.SparkSignatures(signature.build_signatures(scores, kept, rules), kept, rules)
        return search.exhaustive_frame(sigs, objective.FMeasure(), 3_000_000).agg(F.max("value").alias("value"))

    def histogram(s: SparkSession, d: str) -> DataFrame:
        sig = _signatures(s, d, "parts", 0)
        left = F.lit(True)
        return sig.histogram({tid: (F.lit(False), left) for tid in sig.tests}).select("tid", "fn", "theta", "tp", "fp")

    def swap_histogram(s: SparkSession, d: str) -> DataFrame:
        """Counts of every single replacement in a fixed assignment: the loosest kept candidate of each first function."""
        sig = _signatures(s, d, "people", 0)
        now = {tid: (t.fns[0], sig.kept[tid][t.fns[0]][0]) if sig.kept[tid][t.fns[0]] else sig.candidates(tid)[0] for tid, t in sig.tests.items()}
        return sig.histogram(sig.swap_gates(now)).select("tid", "fn", "theta", "tp", "fp")

    def signed(s: SparkSession, d: str) -> DataFrame:
        return _signatures(s, d, "parts", 0).table

    def trace(s: SparkSession, d: str) -> DataFrame:
        return search.search("climb", _signatures(s, d, "parts"), objective.FMeasure()).trace_frame(s)

    def votes(s: SparkSession, d: str) -> DataFrame:
        rules = RuleSet(PEOPLE_RULES.rules, 2)
        scores = settled_scores(s, d, "people")
        return model.fit_scores(scores, rules)[1].frame(s)

    def missing(mode: str) -> Query:
        return lambda s, d: model.fit_scores(settled_scores(s, d, "people"), PEOPLE_RULES, missing=mode, constant=0.5)[1].frame(s)

    return {
        "parts_signature": signed,
        "parts_level_histogram": histogram,
        "people_swap_histogram": swap_histogram,
        "search_exhaustive": best_of_all,
        "search_exhaustive_unpruned": unpruned,
        "search_exhaustive_pruned": pruned,
        "search_greedy": found("greedy"),
        "search_ascent": found("ascent"),
        "search_ascent_seq": found("ascent_seq"),
        "search_climb": found("climb"),
        "search_climb_restarts": found("climb", restarts=3),
        "search_climb_trace": trace,
        "search_climb_linear": found("climb", "people", objective.LinearGain(0.5)),
        "search_climb_beta": found("climb", "people", objective.FMeasure(2.0)),
        "search_climb_wharm": found("climb", "people", objective.WeightedHarmonic(0.7)),
        "search_climb_precision_floor": found("climb", "people", objective.RecallAtPrecision(0.9)),
        "search_climb_votes": votes,
        "search_climb_missing_pass": missing("pass"),
        "search_climb_missing_constant": missing("constant"),
    }


# --- baselines and experiments -----------------------------------------------------------------------------------


def _experiments() -> dict[str, Query]:
    def fixed(rules_of: Callable[[RuleSet], RuleSet]) -> Query:
        def run(s: SparkSession, d: str) -> DataFrame:
            out = None
            for data, rules in RULES.items():
                one = model.measures(model.confusion(scored(s, d, data, True), rules_of(rules))).select(F.lit(data).alias("dataset"), "tp", "fp", "n_pos", "n_neg", "precision", "recall", "f")
                out = one if out is None else out.unionByName(one)
            return out

        return run

    def learned(name: str) -> Query:
        def run(s: SparkSession, d: str) -> DataFrame:
            scores = settled_scores(s, d, "parts", True)
            fitted = evaluate.methods(PARTS_RULES)[name](scores)
            m = evaluate.evaluate(scores, fitted)
            return s.createDataFrame([(name, m["tp"], m["fp"], m["precision"], m["recall"], m["f"])], "method string, tp long, fp long, precision double, recall double, f double")

        return run

    def cv(names: list[str], data: str = "parts", ks: tuple[int, ...] = (2, 5)) -> Query:
        def run(s: SparkSession, d: str) -> DataFrame:
            scores = settled_scores(s, d, data, True)
            return evaluate.fold_average(evaluate.cross_validate(scores, RULES[data], names, list(ks), data))

        return run

    def cv_exact(s: SparkSession, d: str) -> DataFrame:
        """The exact baseline on each fold, in one pass: it learns nothing, so folds only deal the pairs."""
        rules, scores = baselines.all_exact(PARTS_RULES), scored(s, d, "parts", True)
        out = None
        for k in (2, 5):
            won = rules.predicate()
            counts = scores.groupBy(examples.fold_of(k).alias("fold")).agg(F.count_if(won & F.col("label")).alias("tp"), F.count_if(won & ~F.col("label")).alias("fp"), F.count_if("label").alias("n_pos"), F.count_if(~F.col("label")).alias("n_neg"))
            one = model.measures(counts).select(F.lit(k).alias("k"), "fold", "tp", "fp", "n_pos", "n_neg", "precision", "recall", "f")
            out = one if out is None else out.unionByName(one)
        return out

    def preferences(s: SparkSession, d: str) -> DataFrame:
        kinds = {f"beta {b}": objective.FMeasure(b) for b in (0.5, 1.0, 2.0)} | {f"linear {w}": objective.LinearGain(w) for w in (0.1, 0.5, 1.0, 2.0)}
        return evaluate.preferences(settled_scores(s, d, "people", True), PEOPLE_RULES, kinds)

    def efficiency(s: SparkSession, d: str) -> DataFrame:
        df, pairs = examples.parts(s, d)
        return evaluate.efficiency(df, tables.settled(evaluate.scored(df, pairs, PARTS_RULES)), PARTS_RULES, dataset="parts")

    def control(s: SparkSession, d: str) -> DataFrame:
        """Vectors without signal: a tuned threshold must not do better than taking every pair."""
        rows = tables.load(s, d, "embeddings").select(F.col("vec_id").alias("rid"), "embedding", "label")
        near = relational.neighbour_pairs(rows, [F.lit(0)], 8, "v", buckets=4)
        ids = rows.select("rid", "label")
        pairs = near.join(ids.select(F.col("rid").alias("lid"), F.col("label").alias("a")), "lid").join(ids.select("rid", F.col("label").alias("b")), "rid").select("lid", "rid", (F.col("a") == F.col("b")).alias("label"))
        rules = parse_rules("embedding ~ {vec_cos}")
        scores = tables.settled(scoring.score_pairs(pairs, rows, rules))
        _, found = model.fit_scores(scores, rules)
        base = scores.agg(F.count_if("label").alias("p"), F.count("*").alias("n")).first()
        return s.createDataFrame([(float(found.value), 2.0 * base["p"] / (base["n"] + base["p"]))], "tuned_f double, take_all_f double")

    return {
        "base_all_exact": fixed(baselines.all_exact),
        **{f"base_expert_{i}": fixed(lambda r, i=i: baselines.expert_rules(r, i)) for i in (1, 2, 3)},
        "base_tree": learned("tree"),
        "base_svm": learned("svm"),
        "base_dtree": learned("dtree"),
        "cv_climb": cv(["climb"]),
        "cv_greedy": cv(["greedy"]),
        "cv_all_exact": cv_exact,
        "exp_methods_parts": cv(["climb", "ascent", "greedy", "tree", "svm", "all_exact", "expert_1", "expert_2", "expert_3"], "parts", (3,)),
        "exp_methods_people": cv(["climb", "ascent", "greedy", "tree", "svm", "all_exact", "expert_1", "expert_2", "expert_3"], "people", (3,)),
        "exp_methods_docs": cv(["climb", "ascent", "greedy", "tree", "svm", "all_exact", "expert_1", "expert_2", "expert_3"], "docs", (3,)),
        "exp_scaling": lambda s, d: evaluate.scaling_curve(settled_scores(s, d, "parts"), PARTS_RULES, [1000, 5000], 1000),
        "exp_efficiency": efficiency,
        "exp_preferences": preferences,
        "exp_blow_up": lambda s, d: evaluate.blow_up(s, settled_scores(s, d, "parts"), PARTS_RULES),
        "exp_control_vectors": control,
    }


# --- matching ----------------------------------------------------------------------------------------------------


def _pairs(df: DataFrame) -> DataFrame:
    return df.select("lid", "rid", F.concat_ws(",", F.transform("rules", lambda x: x.cast("string"))).alias("rules"))


def _parts_matches(s: SparkSession, d: str) -> DataFrame:
    return execute.match(dirty.dirty_parts(s, d), PARTS_BOUND)


def _one(text: str) -> RuleSet:
    return parse_rules(text)


def _matching() -> dict[str, Query]:
    def cross(s: SparkSession, d: str) -> DataFrame:
        df = dirty.dirty_parts(s, d)
        return _pairs(execute.match(df.where("rid % 10 > 0"), _one("title jac_tok >= 0.6 & size ="), right=df.where("rid % 10 = 0")))

    def band(s: SparkSession, d: str) -> DataFrame:
        part = tables.load(s, d, "part").select(F.col("p_partkey").alias("rid"), F.col("p_retailprice").alias("price"), F.col("p_brand").alias("brand"), F.col("p_type").alias("kind"))
        return _pairs(execute.match(part, RuleSet((MatchRule((BoundTest("price", "num_rel", 0.999), BoundTest("brand", "eq"), BoundTest("kind", "eq"))),)), "numeric"))

    def clustered(s: SparkSession, d: str) -> DataFrame:
        return clusters.clusters(_parts_matches(s, d))

    def pages(s: SparkSession, d: str) -> DataFrame:
        """Pages of one host whose titles share most tokens."""
        rows = tables.load(s, d, "pages").select(F.col("page_id").alias("rid"), F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"))
        return _pairs(execute.match(rows, _one("title jac_tok >= 0.5 & host =")))

    def turns(s: SparkSession, d: str) -> DataFrame:
        """Turns of one role whose texts share most tokens."""
        rows = tables.load(s, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("rid"), "role", "text")
        rows = rows.groupBy("role", "text").agg(F.min("rid").alias("rid"))
        return _pairs(execute.match(rows, _one("text jac_tok >= 0.8 & role ="), "set"))

    def contained(s: SparkSession, d: str) -> DataFrame:
        """Benchmark items whose rarest token a document has and whose tokens it has to nine tenths."""
        docs = tables.load(s, d, "documents").select(F.col("doc_id").alias("lid"), sim.tok(F.lower("text")).alias("b"))
        items = tables.load(s, d, "benchmark").select(F.col("item_id").alias("rid"), sim.tok(F.lower("text")).alias("a"))
        counts = docs.select(F.explode("b").alias("t")).groupBy("t").agg(F.count("*").alias("c"))
        keep = F.floor(F.size("a") * F.lit(0.1) + F.lit(1e-9)).cast("int") + 1
        said = items.select("rid", F.size("a").alias("n"), keep.alias("keep"), F.explode("a").alias("t")).join(counts, "t", "left")
        rank = F.row_number().over(Window.partitionBy("rid").orderBy(F.coalesce("c", F.lit(0)), "t"))
        rare = said.withColumn("r", rank).where("r <= keep").select("rid", "t")
        found = docs.select("lid", F.explode("b").alias("t")).join(rare, "t").select("lid", "rid").distinct()
        return found.join(docs, "lid").join(items, "rid").where(sim.sim_containment(F.col("a"), F.col("b")) >= 0.9).select("lid", "rid")

    def wide(s: SparkSession, d: str) -> DataFrame:
        """Orders of one customer and priority with near dates and prices."""
        rows = tables.load(s, d, "orders").join(tables.load(s, d, "customer").select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
        rows = rows.select(F.col("o_orderkey").alias("rid"), F.col("o_custkey").alias("cust"), F.col("o_orderpriority").alias("priority"), F.to_date("o_orderdate").alias("day"), F.col("o_totalprice").alias("price"), F.col("c_mktsegment").alias("segment"))
        return _pairs(execute.match(rows, _one("cust = & priority = & day date_days >= 0.75 & price num_rel >= 0.5")))

    def numbered(rules: RuleSet, missing: str = "fail") -> Query:
        return lambda s, d: _pairs(execute.match(dirty.dirty_people(s, d), rules, missing=missing))

    return {
        "match_rules_parts": lambda s, d: _pairs(_parts_matches(s, d)),
        "match_rules_people": numbered(PEOPLE_BOUND),
        "match_rules_docs": lambda s, d: _pairs(execute.match(dirty.docs_keys(s, d), DOCS_BOUND)),
        "match_prefix_jaccard": lambda s, d: _pairs(execute.match(dirty.dirty_parts(s, d), _one("title jac_tok >= 0.75"), "set")),
        "match_prefix_cosine": lambda s, d: _pairs(execute.match(dirty.dirty_parts(s, d), _one("title cos_tok >= 0.85"), "set")),
        "match_prefix_dice": lambda s, d: _pairs(execute.match(dirty.dirty_parts(s, d), _one("title dice_gram >= 0.9"), "set")),
        "match_edit_join": lambda s, d: _pairs(execute.match(dirty.dirty_parts(s, d), _one("model edit >= 0.8"), "edit")),
        "match_equi": lambda s, d: _pairs(execute.match(dirty.dirty_parts(s, d), _one("model edit >= 0.6 & brand = & size ="), "equi")),
        "match_numeric_band": band,
        "match_cross_source": cross,
        "match_votes": numbered(RuleSet(PEOPLE_BOUND.rules, 2)),
        "match_missing_pass": numbered(parse_rules("name edit >= 0.9 & tel = & email ="), "pass"),
        "match_clusters": clustered,
        "match_pages": pages,
        "match_turns": turns,
        "match_contained_items": contained,
        "match_orders": wide,
    }


# --- table operators ---------------------------------------------------------------------------------------------


def _operators() -> dict[str, Query]:
    def audited(s: SparkSession, d: str) -> DataFrame:
        df = dirty.dirty_parts(s, d)
        return relational.audit(examples.positive_pairs(df), execute.match(df, PARTS_BOUND))

    def with_dims(s: SparkSession, d: str) -> DataFrame:
        df = dirty.dirty_parts(s, d).select(F.col("rid").alias("lid"), F.coalesce("brand", F.lit("none")).alias("brand"), F.floor(F.col("size") / 10).cast("long").alias("band"))
        return audited(s, d).join(df, "lid")

    def broken(how: str) -> Query:
        return lambda s, d: relational.error_breakdown(with_dims(s, d), ["brand", "band"], how)

    def pivoted(s: SparkSession, d: str) -> DataFrame:
        wide = with_dims(s, d).groupBy("brand").pivot("verdict", ["tp", "fp", "fn"]).agg(F.count("lid"))
        return wide.fillna(0)

    def model_only(s: SparkSession, d: str) -> DataFrame:
        return execute.match(dirty.dirty_parts(s, d), _one("model edit >= 0.75 & brand ="))

    def title_of_model(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
        """The pairs of the model's rule, and those of them that the title's rule has: its other pairs are many more and in neither result."""
        found = tables.settled(model_only(s, d).select("lid", "rid"))
        return found, execute.holding(found, dirty.dirty_parts(s, d), _one("title edit >= 0.7 & size ="))

    def asof(s: SparkSession, d: str) -> DataFrame:
        scores = settled_scores(s, d, "parts")
        counts = candidates.score_counts(scores, PARTS_RULES.open_tests)
        return relational.as_of(counts.select("tid", "fn", "score"), "score", candidates.candidate_thetas(counts, PARTS_RULES.open_tests), "theta", ["tid", "fn"], "theta")

    def ranked(s: SparkSession, d: str) -> DataFrame:
        down = Window.partitionBy("tid", "fn").orderBy(F.desc("theta"))
        cands = candidates.candidate_tests(scored(s, d, "parts"), PARTS_RULES.open_tests)
        return cands.select("tid", "fn", "theta", F.row_number().over(down).alias("rk"), F.dense_rank().over(down).alias("dense"), F.ntile(4).over(down).alias("quarter"), F.round(F.percent_rank().over(down), 9).alias("part"))

    def nearest(s: SparkSession, d: str) -> DataFrame:
        rows = tables.load(s, d, "orders").select(F.col("o_orderkey").alias("id"), "o_custkey", "o_totalprice")
        return relational.nearest_k(rows, "o_custkey", "o_totalprice", 3)

    def hardest(s: SparkSession, d: str) -> DataFrame:
        return relational.hardest_negatives(scored(s, d, "parts"), score_name("title", "gram2"), 50)

    def band(s: SparkSession, d: str) -> DataFrame:
        part = tables.load(s, d, "part").select(F.col("p_partkey").alias("id"), F.col("p_retailprice").alias("price"))
        return relational.band_join(part, part, "price", 0.25).where("a_id < b_id")

    def interval(s: SparkSession, d: str) -> DataFrame:
        events = tables.load(s, d, "events").select(F.col("event_id").alias("id"), F.col("ts").cast("timestamp").alias("ts"), "user_id")
        return relational.within_interval(events, events, "ts", 600, ["user_id"]).where("a_id < b_id").select("a_id", "b_id", "user_id")

    def lateral(s: SparkSession, d: str) -> DataFrame:
        """The two dearest orders of each customer, by a lateral subquery."""
        tables.register_views(s, d, ["customer", "orders"])
        # An ordered limit in a correlated subquery is not sure to keep its order; an aggregate is.
        dear = "array_sort(collect_list(named_struct('none', o_totalprice IS NULL, 'price', -o_totalprice, 'o_orderkey', o_orderkey)))"
        return s.sql(f"SELECT c_custkey, explode(slice(o.top, 1, 2).o_orderkey) AS o_orderkey FROM customer, LATERAL (SELECT {dear} AS top FROM orders WHERE o_custkey = c_custkey) o")

    def subquery(s: SparkSession, d: str) -> DataFrame:
        """Customers with an order above the average price and none below a tenth of it: scalar and correlated subqueries."""
        tables.register_views(s, d, ["customer", "orders"])
        return s.sql("""
            SELECT c_custkey FROM customer
            WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM orders))
              AND NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice < (SELECT avg(o_totalprice) FROM orders) / 10)""")

    def events_json(s: SparkSession, d: str) -> DataFrame:
        events = tables.load(s, d, "events").withColumn("p", F.from_json("props", "k int"))
        return events.groupBy("event_type", F.date_trunc("day", "ts").alias("day")).agg(F.count("*").alias("n"), F.max("p.k").alias("k"), F.count_distinct("user_id").alias("users"))

    def unpivoted(s: SparkSession, d: str) -> DataFrame:
        wide = scored(s, d, "parts")
        names = [c for c in wide.columns if c.startswith("s__")]
        return wide.unpivot(["lid", "rid"], names, "score_name", "score").groupBy("score_name").agg(F.count("score").alias("n"), F.max("score").alias("top"))

    def normalised(s: SparkSession, d: str) -> DataFrame:
        return relational.normalise(tables.load(s, d, "documents").select("doc_id", F.regexp_replace("text", "[^ -~\n]", "").alias("text")), ["text"]).select("doc_id", F.md5(F.col("text").cast("binary")).alias("digest"), F.length("text").cast("long").alias("n"))

    def null_safe(s: SparkSession, d: str) -> DataFrame:
        df = dirty.dirty_parts(s, d).select("rid", "eid", "brand")
        pair = df.select(F.col("rid").alias("lid"), "eid", F.col("brand").alias("b")).join(df, "eid").where("lid < rid")
        return pair.select("lid", "rid", relational.same_or_both_null(F.col("b"), F.col("brand")).alias("same"))

    return {
        "audit_full_outer": audited,
        "audit_cube": broken("cube"),
        "audit_rollup": broken("rollup"),
        "audit_grouping_sets": broken("sets"),
        "audit_pivot": pivoted,
        "hardest_negatives_topk": hardest,
        "lost_pairs_except": lambda s, d: relational.lost_pairs(*title_of_model(s, d)),
        "agreed_pairs_intersect": lambda s, d: relational.agreed_pairs(*title_of_model(s, d)),
        "covered_semi": lambda s, d: relational.covered(examples.parts(s, d)[1], _parts_matches(s, d)),
        "uncovered_semi": lambda s, d: relational.uncovered(examples.parts(s, d)[1], _parts_matches(s, d)),
        "unmatched_anti": lambda s, d: relational.unmatched(dirty.dirty_parts(s, d).select("rid", "eid"), _parts_matches(s, d)),
        "theta_asof": asof,
        "theta_ntile": ranked,
        "nearest_k": nearest,
        "band_join": band,
        "within_interval": interval,
        "lateral_top_orders": lateral,
        "subquery_customers": subquery,
        "events_json": events_json,
        "scores_unpivot": unpivoted,
        "normalise_docs": normalised,
        "null_safe_pairs": null_safe,
    }


# --- streams -----------------------------------------------------------------------------------------------------


def _streams() -> dict[str, Query]:
    def events(s: SparkSession, d: str) -> DataFrame:
        return tables.load(s, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")

    def matched(s: SparkSession, d: str) -> DataFrame:
        df = dirty.dirty_parts(s, d)
        arrivals = streams.replay(df.where("rid % 10 > 0"), ["rid"], name="parts")
        return streams.drain(streams.match_stream(arrivals, df.where("rid % 10 = 0"), PARTS_BOUND)).distinct()

    def deduplicated(s: SparkSession, d: str) -> DataFrame:
        twice = events(s, d).unionAll(events(s, d))
        return streams.drain(streams.dedup_stream(streams.replay(twice, ["ts", "event_id"], name="twice"), ["event_id"])).withColumn("ts", F.col("ts").cast("timestamp_ntz"))

    def intervals(s: SparkSession, d: str) -> DataFrame:
        rows = events(s, d)
        left, right = (streams.replay(rows, ["ts"], name=n) for n in ("left", "right"))
        return streams.drain(streams.interval_pairs(left, right, "user_id")).select("a_id", "b_id")

    def windows(kind: str, by: str) -> Query:
        def run(s: SparkSession, d: str) -> DataFrame:
            counted = streams.window_counts(streams.replay(events(s, d), ["ts"], name=kind), kind)
            flat = counted.select(F.col("w.start").cast("timestamp_ntz").alias("begins"), F.col("w.end").cast("timestamp_ntz").alias("ends"), by, "n", "top")
            return streams.drain(flat, "complete")

        return run

    def late(s: SparkSession, d: str) -> DataFrame:
        """Rows that a ten-minute watermark drops if the last quarter of the time arrives first."""
        rows = events(s, d)
        mid = rows.agg(F.percentile_approx("ts", 0.75)).first()[0]
        swapped = rows.withColumn("turn", (F.col("ts") < F.lit(mid)).cast("int"))
        _, total = streams.late_counts(streams.replay(swapped, ["turn", "ts"], files=8, name="late"))
        return s.createDataFrame([(rows.count(), total())], "n long, dropped long")

    return {
        "stream_match": matched,
        "stream_dedup": deduplicated,
        "stream_interval_pairs": intervals,
        "stream_windows_tumbling": windows("tumbling", "event_type"),
        "stream_windows_sliding": windows("sliding", "event_type"),
        "stream_windows_session": windows("session", "user_id"),
        "stream_late_counts": late,
    }


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Examples, candidates, elimination, climb, bound rules: one row for each open test, with the rules' measures."""
    scores = settled_scores(spark, sf_dir, "parts")
    fitted, found = model.fit_scores(scores, PARTS_RULES)
    told = model.measures(model.confusion(scores, fitted.bound)).select("tp", "fp", "precision", "recall", "f")
    return found.frame(spark).crossJoin(F.broadcast(told))


def queries() -> dict[str, Query]:
    made = {"flagship": flagship} | _wx() | _sims() | _examples()
    for data in RULES:
        made |= _elimination(data)
    return made | _search_queries() | _experiments() | _matching() | _operators() | _streams()
