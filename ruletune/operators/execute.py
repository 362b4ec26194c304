"""Bound rules over whole relations, by joins whose filters lose no match.

A rule is driven by its exact tests as join keys, together with the prefix filter of one set or edit test where the exact keys alone would
leave many candidates; candidates are then verified by the very scores that training used.  The pairs of all rules are united with the
list of rules that found them.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import FORMS, all_qgrams, numbered, once, similarity, within_edit
from ..plans.rules import BoundTest, MatchRule, RuleSet
from ..sources.examples import all_pairs
from ..sources.tables import settled
from .scoring import score_pairs

_SLACK, FREQUENT, HOT_KEY, SLOTS = 1e-9, 10_000, 200, 512
WORDS = 4  # longs of bits by which the sets of two records are compared inside the join
ONE_EDIT, TWO_EDITS = 80, 12  # the longest texts that meet by all their deletions of one, and of two, characters


@dataclass(frozen=True)
class JoinTask:
    """How a rule is driven: exact attributes, and one test with a filter (or none)."""

    rule: int
    exact: tuple[str, ...]
    driver: BoundTest | None
    kind: str  # equi, set, edit, numeric, nested
    edits: tuple[BoundTest, ...] = ()  # of an equi join: edit tests to look at inside it


def plan_rule(index: int, rule: MatchRule, strategy: str = "auto") -> JoinTask:
    tests = [t for t in rule.tests if isinstance(t, BoundTest)]
    if len(tests) != len(rule.tests):
        raise ValueError("bind the rules first")
    exact = tuple(t.attr for t in tests if similarity(t.fn).kind == "exact" and t.theta > 0)
    if strategy == "nested":
        return JoinTask(index, (), None, "nested")
    if strategy == "equi":
        if not exact:
            raise ValueError("no exact test to drive the join")
        return JoinTask(index, exact, None, "equi")
    for kind in ("set", "edit", "numeric"):
        if strategy not in ("auto", kind):
            continue
        found = sorted((t for t in tests if similarity(t.fn).kind == kind and t.theta > 0), key=lambda t: -t.theta)
        if found:
            return JoinTask(index, exact, found[0], kind)
    return JoinTask(index, exact, None, "equi" if exact else "nested")


def _need(fn: str, theta: float, n: Column) -> Column:
    """The least overlap, and size, of a partner of a set of size n."""
    share = theta / (2 - theta) if fn.startswith("dice") else theta * theta if fn.startswith("cos") else theta
    return F.ceil(n * F.lit(share) - F.lit(_SLACK)).cast("int")


def _ordered(rows: DataFrame) -> DataFrame:
    """`toks` from rare to frequent, with hashes for ties: frequent tokens come last by their counts.

    Only tokens with at least a 1/FREQUENT share of all occurrences are counted as frequent, so the table that travels has at most FREQUENT rows.
    """
    exploded = rows.select(F.explode("toks").alias("t")).groupBy("t").agg(F.count("*").alias("c"))
    total = F.broadcast(exploded.agg(F.sum("c").alias("total")))
    often = exploded.crossJoin(total).where(F.col("c") * FREQUENT >= F.col("total")).where("c > 1")
    # A look-up in a map reads it from its start, so the table is an array of small maps by hash.
    slot = lambda t: F.pmod(F.xxhash64(t), F.lit(SLOTS)).cast("int")
    dealt = often.groupBy(slot(F.col("t")).alias("s")).agg(F.map_from_entries(F.collect_list(F.struct("t", "c"))).alias("m"))
    none = F.map_from_arrays(F.array().cast("array<string>"), F.array().cast("array<bigint>"))
    maps = dealt.agg(F.map_from_entries(F.collect_list(F.struct("s", "m"))).alias("by"))
    table = maps.select(F.transform(F.sequence(F.lit(0), F.lit(SLOTS - 1)), lambda i: F.coalesce(F.element_at("by", i.cast("int")), none)).alias("often"))
    # Each record's tokens are looked up and sorted once, before slices read them.
    ranked = F.transform("toks", lambda t: F.struct(F.coalesce(F.element_at(F.get("often", slot(t)), t), F.lit(0)).alias("c"), F.xxhash64(t).alias("h"), t.alias("t")))
    return once(rows.crossJoin(F.broadcast(table)), "sorted", F.transform(F.array_sort(ranked), lambda x: x["t"])).drop("often", "toks").withColumnRenamed("sorted", "toks")


def _overlap(fn: str, theta: float, n: Column, m: Column) -> Column:
    """The least overlap of sets of sizes n and m that are that similar."""
    if fn.startswith("cos"):
        return F.sqrt(n * m) * F.lit(theta) - F.lit(_SLACK)
    return (n + m) * F.lit(theta / 2 if fn.startswith("dice") else theta / (1 + theta)) - F.lit(_SLACK)


def _bits(toks: Column, words: int = WORDS) -> list[Column]:
    """The tokens' hashes as a set of 64 * `words` bits, in longs."""
    at = F.transform(toks, lambda t: F.pmod(F.xxhash64(t), F.lit(64 * words)).cast("int"))

    def word(w: int) -> Column:
        own = F.filter(at, lambda x: F.floor(x / F.lit(64)) == F.lit(w))
        return F.aggregate(own, F.lit(0).cast("long"), lambda acc, x: acc.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), x - F.lit(64 * w))))

    return [word(w).alias(f"b{w}") for w in range(words)]


def _may_overlap(fn: str, theta: float) -> Column:
    """Whether sets of sizes ln and rn can overlap enough, by what follows the places li and ri of a shared token and by their bits.

    A bit that one set alone has stands for a token that it alone has.  Of a pair that matches, the row of its first shared token passes.
    """
    alone = lambda x, y: sum((F.bit_count(F.col(f"{x}b{w}").bitwiseAND(F.bitwise_not(F.col(f"{y}b{w}")))) for w in range(WORDS)), F.lit(0))
    n, m = F.col("ln"), F.col("rn")
    most = F.least(n - F.col("li"), m - F.col("ri"), n - alone("l", "r"), m - alone("r", "l"))
    return most >= _overlap(fn, theta, n, m)


def _prefix_join(left: DataFrame, right: DataFrame, exact: list[str], same: bool, sizes: Column, more: tuple[str, ...] = ()) -> DataFrame:
    """Distinct (lid, rid) that share a prefix token and the exact keys, and pass the size filter; that may look at the token's places li, ri and at `more` columns of both sides."""
    a = left.select(F.col("rid").alias("lid"), *exact, F.col("n").alias("ln"), *(F.col(c).alias(f"l{c}") for c in more), F.posexplode("prefix").alias("li", "t"))
    b = right.select("rid", *exact, F.col("n").alias("rn"), *(F.col(c).alias(f"r{c}") for c in more), F.posexplode("prefix").alias("ri", "t"))
    joined = a.join(b.hint("merge"), [*exact, "t"]).where(sizes)
    return (joined.where("lid < rid") if same else joined).select("lid", "rid").distinct()


def _set_pairs(left: DataFrame, right: DataFrame | None, task: JoinTask) -> DataFrame:
    t, form = task.driver, FORMS[similarity(task.driver.fn).form]
    keys = [f"x{i}" for i in range(len(task.exact))]

    def side(df: DataFrame) -> DataFrame:
        rows = df.select("rid", *(F.col(a).alias(k) for a, k in zip(task.exact, keys, strict=True)), F.col(t.attr).alias("v")).where("v IS NOT NULL")
        rows = once(rows, "toks", form(F.col("v"))).drop("v")
        # Two empty sets are alike: they meet under a token of their own.
        return rows.withColumn("n", F.size("toks")).withColumn("toks", F.when(F.col("n") == 0, F.array(F.lit(""))).otherwise(F.col("toks")))

    a = side(left)
    b = a if right is None else side(right)
    if right is not None:
        both = _ordered(a.withColumn("_l", F.lit(True)).unionByName(b.withColumn("_l", F.lit(False))))
    else:
        both = _ordered(a)
    prefix = F.slice("toks", F.lit(1), F.greatest(F.lit(1), F.col("n") - _need(t.fn, t.theta, F.col("n")) + 1))
    # Bits are made before prefixes become rows, each token's hash once.
    prefixed = both.select("rid", *keys, "n", *(["_l"] if right is not None else []), prefix.alias("prefix"), *_bits(F.col("toks")))
    more = tuple(f"b{w}" for w in range(WORDS))
    sizes = (_need(t.fn, t.theta, F.col("ln")) <= F.col("rn")) & (_need(t.fn, t.theta, F.col("rn")) <= F.col("ln")) & _may_overlap(t.fn, t.theta)
    if right is None:
        return _prefix_join(prefixed, prefixed, keys, True, sizes, more)
    return _prefix_join(prefixed.where("_l"), prefixed.where("NOT _l"), keys, False, sizes, more)


def _deletion_limit(theta: float) -> int:
    """Pairs whose longer text is shorter than this differ in at most one edit (or two, if short) and meet by deletions; 0: none."""
    if theta >= 1:
        return ONE_EDIT + 1
    below = lambda edits: math.ceil(edits / (1 - theta) - 1e-6)
    return max(min(below(2), ONE_EDIT + 1), min(below(3), TWO_EDITS + 1))


def _without_one(text: Column) -> Column:
    """`text` without each of its characters, as an array."""
    cut = F.transform(F.sequence(F.lit(1), F.length(text)), lambda i: F.concat(F.substring(text, F.lit(1), i - 1), F.substring(text, i + 1, F.length(text))))
    return F.when(F.length(text) > 0, cut).otherwise(F.array().cast("array<string>"))


def _deletion_pairs(left: DataFrame, right: DataFrame | None, task: JoinTask, limit: int) -> DataFrame:
    """Texts below `limit`: two within k edits have a text in common that is either without at most k characters; they meet under its hash."""
    theta, attr, keys = task.driver.theta, task.driver.attr, [f"x{i}" for i in range(len(task.exact))]

    def side(df: DataFrame) -> DataFrame:
        rows = _keyed(df, task.exact, {"s": F.col(attr).cast("string")}).where("s IS NOT NULL").withColumn("n", F.length("s")).where(F.col("n") < limit)
        # The most edits to a partner, which may be longer.
        rows = rows.withColumn("k", F.floor(F.least(F.col("n") / F.lit(theta), F.lit(limit - 1)) * F.lit(1 - theta) + F.lit(_SLACK)))
        rows = once(rows, "one", F.when(F.col("k") > 0, F.array_distinct(_without_one(F.col("s")))).otherwise(F.array().cast("array<string>")))
        two = F.when(F.col("k") > 1, F.flatten(F.transform("one", _without_one))).otherwise(F.array().cast("array<string>"))
        return once(rows, "v", F.array_distinct(F.transform(F.concat(F.array("s"), "one", two), lambda x: F.xxhash64(x)))).select("rid", *keys, "n", F.explode("v").alias("t"))

    a, b = side(left).withColumnsRenamed({"rid": "lid", "n": "ln"}), side(left if right is None else right).withColumnRenamed("n", "rn")
    joined = a.join(b.hint("merge"), [*keys, "t"]).where(F.abs(F.col("ln") - F.col("rn")) <= F.greatest("ln", "rn") * F.lit(1 - theta) + F.lit(_SLACK))
    return (joined.where("lid < rid") if right is None else joined).select("lid", "rid").distinct()


def _edit_pairs(left: DataFrame, right: DataFrame | None, task: JoinTask) -> DataFrame:
    """Short texts meet by deletions, others by numbered q-grams: texts within the bound share at least L - q + 1 - q (1 - theta) L of them, L the longer length.

    Grams of two serve texts for which that is 1 or more; shorter ones, and their partners, meet by single characters.
    """
    theta, attr = task.driver.theta, task.driver.attr
    keys = [f"x{i}" for i in range(len(task.exact))]
    two = 2 * theta - 1 > 1e-6
    short = 2 / (2 * theta - 1) if two else math.inf  # texts below this length have no sure gram of two
    limit = _deletion_limit(theta)

    def side(df: DataFrame, q: int) -> DataFrame:
        rows = df.select("rid", *(F.col(a).alias(k) for a, k in zip(task.exact, keys, strict=True)), F.col(attr).cast("string").alias("s")).where("s IS NOT NULL")
        rows = rows.withColumn("n", F.length("s")).where(F.col("n") >= F.lit(limit * theta - _SLACK))
        rows = rows.where(F.col("n") >= F.lit(short)) if q == 2 else rows.where(F.col("n") <= F.lit(short / theta)) if two else rows
        rows = once(rows, "g", all_qgrams(F.col("s"), q)).withColumn("toks", F.when(F.col("n") < q, F.array(F.lit(""))).otherwise(numbered(F.col("g"))))
        return rows.drop("s", "g")

    longest = F.greatest("ln", "rn")
    sizes = (F.abs(F.col("ln") - F.col("rn")) <= longest * F.lit(1 - theta) + F.lit(_SLACK)) & (longest >= limit)
    found = _deletion_pairs(left, right, task, limit)
    for q in (2, 1) if two and limit * theta <= short / theta else (2,) if two else (1,):
        a = side(left, q)
        both = _ordered(a if right is None else a.withColumn("_l", F.lit(True)).unionByName(side(right, q).withColumn("_l", F.lit(False))))
        keep = F.floor(F.col("n") * F.lit(q * (1 - theta)) + F.lit(_SLACK)).cast("int") + 1
        both = both.withColumn("prefix", F.slice("toks", F.lit(1), F.greatest(F.lit(1), keep)))
        found = found.union(_prefix_join(both, both, keys, True, sizes) if right is None else _prefix_join(both.where("_l"), both.where("NOT _l"), keys, False, sizes))
    return found.distinct()


def _numeric_pairs(left: DataFrame, right: DataFrame | None, task: JoinTask) -> DataFrame:
    """Values of one sign whose ratio reaches theta lie in the same or neighbouring logarithmic bins."""
    theta, attr = task.driver.theta, task.driver.attr
    keys = [f"x{i}" for i in range(len(task.exact))]
    width = -math.log(theta) if theta < 1 else 1e-6
    value = F.col("v")
    bin_of = F.when(value == 0, F.lit(0)).otherwise(F.floor(F.log(F.abs(value)) / F.lit(width)))

    def side(df: DataFrame) -> DataFrame:
        rows = df.select("rid", *(F.col(a).alias(k) for a, k in zip(task.exact, keys, strict=True)), F.col(attr).cast("double").alias("v")).where("v IS NOT NULL")
        return rows.select("rid", *keys, F.signum("v").alias("sign"), bin_of.alias("bin"))

    a, b = side(left).withColumnRenamed("rid", "lid"), side(left if right is None else right)
    b = b.withColumn("bin", F.explode(F.array(F.col("bin") - 1, F.col("bin"), F.col("bin") + 1)))
    joined = a.join(b, [*keys, "sign", "bin"])
    return (joined.where("lid < rid") if right is None else joined).select("lid", "rid").distinct()


def _keyed(df: DataFrame, exact: tuple[str, ...], extra: dict[str, Column]) -> DataFrame:
    """rid, the exact attributes as x0, x1, ..., and more columns."""
    return df.select("rid", *(F.col(a).alias(f"x{i}") for i, a in enumerate(exact)), *(c.alias(k) for k, c in extra.items())).dropna(subset=[f"x{i}" for i in range(len(exact))])


def _equi_pairs(df: DataFrame, right: DataFrame | None, exact: tuple[str, ...], edits: list[BoundTest]) -> DataFrame:
    """(lid, rid) that agree on `exact`; lengths, bits and bounded edit distances are looked at inside the join, so that pairs which fail are never rows.

    Bits stand for a text's numbered characters: an edit takes away one of these and adds one at most, so each that one text alone has costs an edit.
    Keys with more than HOT_KEY records on the left are split: their records are dealt over parts, and the right side is repeated for each.
    """
    keys = [f"x{i}" for i in range(len(exact))]
    texts = {f"e{j}": F.col(t.attr).cast("string") for j, t in enumerate(edits)}
    tasks = max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), 2 * df.sparkSession.sparkContext.defaultParallelism)
    more = [f"{c}{j}" for j in range(len(edits)) for c in "enb"]

    def side(d: DataFrame) -> DataFrame:
        rows = _keyed(d, exact, texts)
        if edits:  # few bytes, much work: the records must not be gathered in as few tasks as their bytes suggest
            rows = rows.repartition(tasks, "rid")
        for j in range(len(edits)):
            rows = once(rows, "g", all_qgrams(F.col(f"e{j}"), 1)).withColumns({f"n{j}": F.length(f"e{j}"), f"b{j}": _bits(numbered(F.col("g")), 1)[0]}).drop("g")
        return rows

    a, b = side(df), side(df if right is None else right)
    hot = _keyed(df, exact, {}).groupBy(*keys).agg(F.count("*").alias("c")).where(F.col("c") > HOT_KEY).select(*keys, F.ceil(F.col("c") / F.lit(HOT_KEY)).cast("int").alias("parts"))
    # There are at most a HOT_KEY-th as many hot keys as records; Spark picks their way from their measured size.
    one = lambda d: d.join(hot, keys, "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    a = one(a).withColumn("part", F.pmod(F.xxhash64("rid"), F.col("parts")).cast("int")).drop("parts").select(F.col("rid").alias("lid"), *keys, "part", *(F.col(k).alias(f"l{k}") for k in more))
    b = one(b).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("parts")
    if edits:
        a = a.repartition(tasks, *keys, "part")
    near = F.col("lid") < F.col("rid") if right is None else F.lit(True)
    alone = lambda x, y: F.bit_count(F.col(x).bitwiseAND(F.bitwise_not(F.col(y))))
    for j, t in enumerate(edits):
        n, m, x, y = F.col(f"ln{j}"), F.col(f"n{j}"), f"lb{j}", f"b{j}"
        most = F.greatest(n, m) * F.lit(1 - t.theta) + F.lit(_SLACK)
        near &= (F.abs(n - m) <= most) & (alone(x, y) <= most) & (alone(y, x) <= most)
    for j, t in enumerate(edits):
        near &= within_edit(F.col(f"le{j}"), F.col(f"e{j}"), t.theta)
    return a.alias("a").join(b.hint("merge").alias("b"), [*keys, "part"]).where(near).select("lid", "rid")


def _prefix_estimate(df: DataFrame, task: JoinTask) -> int:
    """Candidates of an edit driver: of gram prefixes the sum of c (c - 1) / 2 over exact keys and grams, times a prefix's share; one for each deletion of a short text."""
    theta, keys = task.driver.theta, [f"x{i}" for i in range(len(task.exact))]
    limit, every = _deletion_limit(theta), _keyed(df, task.exact, {"s": F.col(task.driver.attr).cast("string")})
    rows = every.where(F.length("s") >= F.lit(max(2.0, limit * theta - _SLACK)))
    grams = once(rows, "g", all_qgrams(F.col("s"), 2)).select(*keys, F.explode("g").alias("g"), F.length("s").alias("n"))
    counts = grams.groupBy(*keys, "g").agg(F.count("*").alias("c"))
    total = counts.agg(F.sum(F.col("c") * (F.col("c") - 1) / 2)).first()[0] or 0
    n = F.length("s")
    deletions = every.where(n < limit).agg(F.sum(F.when(n <= TWO_EDITS, n * (n + 1) / 2).otherwise(n))).first()[0] or 0
    return int(total * min(1.0, 2 * (1 - theta)) + deletions)  # the share of a text's grams that its prefix has


def candidate_pairs(df: DataFrame, task: JoinTask, right: DataFrame | None = None, max_pairs: int = 5_000_000) -> DataFrame:
    """(lid, rid) that may match; no match of the rule is missing."""
    if task.kind == "set":
        return _set_pairs(df, right, task)
    if task.kind == "edit":
        return _edit_pairs(df, right, task)
    if task.kind == "numeric":
        return _numeric_pairs(df, right, task)
    if task.kind == "equi":
        return _equi_pairs(df, right, task.exact, list(task.edits))
    if right is None:
        return all_pairs(df, max_pairs)
    if df.count() * right.count() > max_pairs:
        raise ValueError(f"more than {max_pairs} pairs")
    return df.select(F.col("rid").alias("lid")).crossJoin(right.select("rid"))


def _edits(rule: MatchRule) -> tuple[BoundTest, ...]:
    return tuple(t for t in rule.tests if similarity(t.fn).kind == "edit" and t.theta > 0)


def estimated_pairs(df: DataFrame, attrs: list[str]) -> int:
    """Candidates that exact keys leave: the sum of c (c - 1) / 2 over their values."""
    if not attrs:
        return 0
    counts = df.dropna(subset=attrs).groupBy(*attrs).agg(F.count("*").alias("c"))
    return int(counts.agg(F.sum(F.col("c") * (F.col("c") - 1) / 2)).first()[0] or 0)


def _absent(rule: MatchRule) -> list[Column]:
    """For each test of `rule` that can drive a join: that a record has no value for it.  Other tests: never."""
    kinds = [similarity(t.fn).kind if t.theta > 0 else "" for t in rule.tests]
    value = lambda t, kind: F.col(t.attr).cast("double") if kind == "numeric" else F.col(t.attr)
    return [value(t, kind).isNull() if kind in ("exact", "set", "edit", "numeric") else F.lit(False) for t, kind in zip(rule.tests, kinds, strict=True)]


def passing_pairs(df: DataFrame, index: int, rule: MatchRule, right: DataFrame | None = None, whole: bool = True, max_pairs: int = 5_000_000) -> DataFrame:
    """(lid, rid) that may match where absent values pass; no match of the rule is missing.

    Records are parted by which tested values they lack; two parts are joined on the tests for which both have values.  Where no test is
    left, every pair of the two parts holds (with `whole`; else none does), so nothing but the result grows.
    """
    lacks = F.array(*(a.cast("int") for a in _absent(rule)))
    sides = [d.withColumn("_lacks", lacks) for d in (df, df if right is None else right)]
    found = [sorted(tuple(r["_lacks"]) for r in d.select("_lacks").distinct().collect()) for d in sides]
    part = lambda d, p: d.where(F.col("_lacks") == F.array(*map(F.lit, p))).drop("_lacks")
    out = df.sparkSession.createDataFrame([], df.select(F.col("rid").alias("lid"), "rid").schema)
    for p in found[0]:
        for q in found[1]:
            if right is None and p > q:
                continue
            left, other = part(sides[0], p), None if right is None and p == q else part(sides[1], q)
            tests = tuple(t for t, x, y in zip(rule.tests, p, q, strict=True) if not x and not y)
            if tests:
                pairs = candidate_pairs(left, plan_rule(index, MatchRule(tests)), other, max_pairs)
            elif whole:
                pairs = left.select(F.col("rid").alias("lid")).crossJoin((left if other is None else other).select("rid"))
                pairs = pairs.where("lid < rid") if other is None else pairs
            else:
                continue
            if right is None and other is not None:
                pairs = pairs.select(F.least("lid", "rid").alias("lid"), F.greatest("lid", "rid").alias("rid"))
            out = out.unionByName(pairs)
    return out


def holding(pairs: DataFrame, df: DataFrame, rules: RuleSet) -> DataFrame:
    """Those of the distinct `pairs` (lid, rid) that the rules match, by their scores: no join of records looks for others."""
    return score_pairs(pairs, df, rules).where(rules.predicate("fail")).select("lid", "rid")


def match(df: DataFrame, rules: RuleSet, strategy: str = "auto", right: DataFrame | None = None, missing: str = "fail", max_pairs: int = 5_000_000) -> DataFrame:
    """(lid, rid, rules): the pairs that match, and the numbers of the rules that hold for them.

    `auto` drives a rule by its exact keys alone if they leave few candidates, or fewer than the filter's keys would, else with a filter too.  With a policy that lets null
    scores pass, records are parted by what they lack (`passing_pairs`), whatever the strategy, unless it is `nested`.
    """
    rules.check(df)
    passes = missing in ("pass", "drop_test") and strategy != "nested"
    found = None
    if passes:  # every two parts read the records again
        df, right = settled(df), None if right is None else settled(right)
    few = 50 * max(1, df.count()) if strategy == "auto" else 0
    for i, rule in enumerate(rules.rules):
        task = plan_rule(i, rule, strategy)
        if strategy == "auto" and task.exact and task.driver:
            equal = estimated_pairs(df, list(task.exact))
            if equal <= few or task.kind == "edit" and not passes and equal <= _prefix_estimate(df, task):
                task = JoinTask(i, task.exact, None, "equi")
        if task.kind == "equi" and not passes:
            task = JoinTask(i, task.exact, None, "equi", _edits(rule))
        one = RuleSet((rule,))
        near = passing_pairs(df, i, rule, right, missing == "pass", max_pairs) if passes else candidate_pairs(df, task, right, max_pairs)
        pairs = score_pairs(near, df, one, right).where(one.predicate(missing)).select("lid", "rid", F.lit(i).alias("rule"))
        found = pairs if found is None else found.unionByName(pairs)
    grouped = found.groupBy("lid", "rid").agg(F.array_sort(F.collect_set("rule")).alias("rules"))
    return grouped.where(F.size("rules") >= rules.min_votes) if rules.min_votes > 1 else grouped
