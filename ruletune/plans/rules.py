"""Matching rules: bound and open tests, conjunctions, and disjunctions of these.

A score lives in the column `score_name(attr, fn)` of a score frame, whichever test asks for it.
"""

from __future__ import annotations

import json
import re
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import similarity


def score_name(attr: str, fn: str) -> str:
    return f"s__{attr}__{fn}"


def _reaches(attr: str, fn: str, theta: float, missing: str, constant: float) -> Column:
    score = F.col(score_name(attr, fn))
    if missing in ("pass", "drop_test"):
        return F.coalesce(score >= F.lit(theta), F.lit(True))
    return F.coalesce(score, F.lit(constant)) >= F.lit(theta) if missing == "constant" else F.coalesce(score >= F.lit(theta), F.lit(False))


@dataclass(frozen=True)
class BoundTest:
    """A function and a threshold for an attribute: holds if the score reaches the threshold."""

    attr: str
    fn: str
    theta: float = 1.0

    def predicate(self, missing: str = "fail", constant: float = 0.0) -> Column:
        return _reaches(self.attr, self.fn, self.theta, missing, constant)

    def __str__(self) -> str:
        return f"{self.attr} =" if (self.fn, self.theta) == ("eq", 1.0) else f"{self.attr} {self.fn} >= {self.theta!r}"


@dataclass(frozen=True)
class OpenTest:
    """An attribute with functions to choose from and a closed range of thresholds; one instance serves all rules."""

    tid: str
    attr: str
    fns: tuple[str, ...]
    lo: float = 0.0
    hi: float = 1.0

    def __post_init__(self) -> None:
        if not self.fns or len(set(self.fns)) != len(self.fns) or self.lo > self.hi:
            raise ValueError(f"test {self.tid}: functions must be distinct and there must be one, and lo <= hi")
        for fn in self.fns:
            similarity(fn)

    def predicate(self, missing: str = "fail", constant: float = 0.0) -> Column:
        """Some function reaches the lower end."""
        held = _reaches(self.attr, self.fns[0], self.lo, missing, constant)
        for fn in self.fns[1:]:
            held = held | _reaches(self.attr, fn, self.lo, missing, constant)
        return held

    def __str__(self) -> str:
        return f"{self.tid}: {self.attr} ~ {{{','.join(self.fns)}}} in [{self.lo!r},{self.hi!r}]"


Test = BoundTest | OpenTest
Assignment = dict[str, tuple[str, float]]  # open test -> function, threshold


def is_instance(bound: BoundTest, test: OpenTest) -> bool:
    return bound.attr == test.attr and bound.fn in test.fns and test.lo <= bound.theta <= test.hi


@dataclass(frozen=True)
class MatchRule:
    """All tests hold."""

    tests: tuple[Test, ...]

    def __post_init__(self) -> None:
        if not self.tests:
            raise ValueError("a rule needs a test")

    def predicate(self, missing: str = "fail", constant: float = 0.0) -> Column:
        """Exact tests first, as they are cheap.  With `drop_test` a rule none of whose scores is known does not hold."""
        ordered = sorted(self.tests, key=lambda t: not (isinstance(t, BoundTest) and t.fn == "eq"))
        held = ordered[0].predicate(missing, constant)
        for t in ordered[1:]:
            held = held & t.predicate(missing, constant)
        if missing == "drop_test":
            known = F.lit(False)
            for t in self.tests:
                for fn in (t.fn,) if isinstance(t, BoundTest) else t.fns:
                    known = known | F.col(score_name(t.attr, fn)).isNotNull()
            held = held & known
        return held

    def __str__(self) -> str:
        return " & ".join(map(str, self.tests))


@dataclass(frozen=True)
class RuleSet:
    """A pair matches if at least `min_votes` of the rules hold (1: a disjunction)."""

    rules: tuple[MatchRule, ...]
    min_votes: int = 1

    def __post_init__(self) -> None:
        if not self.rules or not 1 <= self.min_votes <= len(self.rules):
            raise ValueError("a rule set needs a rule, and votes between 1 and the number of rules")
        known: dict[str, OpenTest] = {}
        for t in (t for r in self.rules for t in r.tests if isinstance(t, OpenTest)):
            if known.setdefault(t.tid, t) != t:
                raise ValueError(f"two different tests are called {t.tid}")

    @property
    def open_tests(self) -> list[OpenTest]:
        return list({t.tid: t for r in self.rules for t in r.tests if isinstance(t, OpenTest)}.values())

    @property
    def bound_tests(self) -> list[BoundTest]:
        return list(dict.fromkeys(t for r in self.rules for t in r.tests if isinstance(t, BoundTest)))

    @property
    def scores(self) -> list[tuple[str, str]]:
        """Attribute and function of every score that the rules can ask for."""
        asked = [(t.attr, fn) for r in self.rules for t in r.tests for fn in ((t.fn,) if isinstance(t, BoundTest) else t.fns)]
        return list(dict.fromkeys(asked))

    def bind(self, assignment: Assignment) -> RuleSet:
        """Each open test that the assignment names becomes its instance, in every rule."""

        def bound(t: Test) -> Test:
            if isinstance(t, BoundTest) or t.tid not in assignment:
                return t
            made = BoundTest(t.attr, *assignment[t.tid])
            if not is_instance(made, t):
                raise ValueError(f"{made} is no instance of {t}")
            return made

        return replace(self, rules=tuple(MatchRule(tuple(map(bound, r.tests))) for r in self.rules))

    def predicate(self, missing: str = "fail", constant: float = 0.0) -> Column:
        held = [r.predicate(missing, constant) for r in self.rules]
        if self.min_votes == 1:
            any_of = held[0]
            for h in held[1:]:
                any_of = any_of | h
            return any_of
        votes = held[0].cast("int")
        for h in held[1:]:
            votes = votes + h.cast("int")
        return votes >= self.min_votes

    def check(self, df: DataFrame) -> None:
        """Raise unless the relation has every attribute."""
        if lost := sorted({a for a, _ in self.scores} - set(df.columns)):
            raise ValueError(f"the relation lacks {lost}")

    def to_json(self) -> str:
        tests = lambda r: [{"attr": t.attr, "fn": t.fn, "theta": repr(t.theta)} if isinstance(t, BoundTest) else {"tid": t.tid, "attr": t.attr, "fns": list(t.fns), "lo": repr(t.lo), "hi": repr(t.hi)} for t in r.tests]
        return json.dumps({"min_votes": self.min_votes, "rules": [tests(r) for r in self.rules]})

    @staticmethod
    def from_json(text: str) -> RuleSet:
        said = json.loads(text)
        test = lambda t: OpenTest(t["tid"], t["attr"], tuple(t["fns"]), float(t["lo"]), float(t["hi"])) if "tid" in t else BoundTest(t["attr"], t["fn"], float(t["theta"]))
        return RuleSet(tuple(MatchRule(tuple(map(test, r))) for r in said["rules"]), said["min_votes"])

    def __str__(self) -> str:
        return "\n".join(map(str, self.rules))


_OPEN = re.compile(r"^(?:(\w+):\s*)?(\w+)\s*~\s*\{([\w,\s]+)\}(?:\s*in\s*\[([^,\]]+),([^\]]+)\])?$")
_BOUND = re.compile(r"^(\w+)\s+(\w+)\s*>=\s*(\S+)$")


def parse_rules(text: str, min_votes: int = 1) -> RuleSet:
    """Rules from lines such as `name ~ {edit,gram2} in [0,1] & tel =`; an open test without a name is called by its attribute."""

    def test(part: str) -> Test:
        if m := re.match(r"^(\w+)\s*=$", part):
            return BoundTest(m[1], "eq", 1.0)
        if m := _OPEN.match(part):
            return OpenTest(m[1] or m[2], m[2], tuple(x.strip() for x in m[3].split(",")), float(m[4] or 0), float(m[5] or 1))
        if m := _BOUND.match(part):
            similarity(m[2])
            return BoundTest(m[1], m[2], float(m[3]))
        raise ValueError(f"cannot read {part!r}")

    lines = [x.strip() for x in text.strip().splitlines() if x.strip()]
    return RuleSet(tuple(MatchRule(tuple(test(p.strip()) for p in line.split("&"))) for line in lines), min_votes)


def loosest(rules: RuleSet) -> RuleSet:
    """Open tests as wide as they go; a rule set that holds wherever some instance does."""
    return rules


def tightest(rules: RuleSet) -> RuleSet:
    """Every open test at its first function and upper end."""
    return rules.bind({t.tid: (t.fns[0], t.hi) for t in rules.open_tests})


def suggest_rules(df: DataFrame, attrs: list[str], fns: tuple[str, ...] = ("edit", "gram2"), ratio: float = 0.9) -> RuleSet:
    """One rule for each attribute that is nearly a key (distinct values over rows), each an open test."""
    row = df.agg(F.count("*").alias("n"), *(F.approx_count_distinct(a).alias(a) for a in attrs)).first()
    near = [a for a in attrs if row["n"] and row[a] >= ratio * row["n"]]
    if not near:
        raise ValueError("no attribute is nearly a key")
    return RuleSet(tuple(MatchRule((OpenTest(a, a, fns),)) for a in near))
