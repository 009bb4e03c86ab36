"""Choosing k rules that are both interesting and different: scores, queues and baselines on the driver."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def rule_diff(matches: DataFrame) -> DataFrame:
    """(rule_i, rule_j, inter, uni, diff) for every two rules with a match; matches: distinct (rule, id), with a boolean ``fresh`` if only pairs with a fresh rule are wanted.

    Entities with the same rules are counted once, so pairs are formed for each set of rules that occurs; at most one row for each pair leaves."""
    matches = matches.withColumn("fresh", F.lit(True)) if "fresh" not in matches.columns else matches
    sizes = matches.groupBy("rule").agg(F.count("*").alias("n"), F.bool_or("fresh").alias("fresh"))
    new = lambda x, y: F.col(x) | F.col(y)
    held = matches.groupBy("id").agg(F.array_sort(F.collect_list(F.struct("rule", "fresh"))).alias("held")).groupBy("held").agg(F.count("*").alias("n"))
    both = held.select("n", "held", F.explode("held").alias("a")).select("n", "a", F.explode("held").alias("b")).where((F.col("a.rule") < F.col("b.rule")) & new("a.fresh", "b.fresh"))
    inter = both.groupBy(F.col("a.rule").alias("rule_i"), F.col("b.rule").alias("rule_j")).agg(F.sum("n").alias("inter"))
    pairs = sizes.select(F.col("rule").alias("rule_i"), F.col("n").alias("ni"), F.col("fresh").alias("fi")).join(sizes.select(F.col("rule").alias("rule_j"), F.col("n").alias("nj"), F.col("fresh").alias("fj")), (F.col("rule_i") < F.col("rule_j")) & new("fi", "fj"))
    out = pairs.join(inter, ["rule_i", "rule_j"], "left").fillna(0, ["inter"]).withColumn("uni", F.col("ni") + F.col("nj") - F.col("inter"))
    return out.select("rule_i", "rule_j", "inter", "uni", (1 - F.col("inter") / F.col("uni")).alias("diff"))


def rule_diff_estimate(matches: DataFrame, lg_k: int = 12) -> DataFrame:
    """The same pairs from theta sketches of the match sets, for sets too large to join; diff is an estimate, as the flag says."""
    s = matches.groupBy("rule").agg(F.theta_sketch_agg("id", F.lit(lg_k)).alias("s"))
    pairs = s.select(F.col("rule").alias("rule_i"), F.col("s").alias("a")).join(s.select(F.col("rule").alias("rule_j"), F.col("s").alias("b")), F.col("rule_i") < F.col("rule_j"))
    inter, uni = F.theta_sketch_estimate(F.theta_intersection("a", "b")), F.theta_sketch_estimate(F.theta_union("a", "b"))
    return pairs.select("rule_i", "rule_j", inter.alias("inter"), uni.alias("uni"), (1 - inter / uni).alias("diff"), F.lit(True).alias("estimated"))


@dataclass
class Scores:
    """Confidences and differences of rules by name, with the parameters of the objective; n = supp(q) * supp(not q)."""

    conf: dict[str, float]
    diff: Callable[[str, str], float]
    n: float
    k: int
    lam: float = 0.5

    def pair(self, a: str, b: str) -> float:
        w = max(1, self.k - 1)
        return (1 - self.lam) / (self.n * w) * (self.conf[a] + self.conf[b]) + 2 * self.lam / w * self.diff(a, b)

    def objective(self, chosen: Iterable[str]) -> float:
        chosen = list(chosen)
        spread = sum(self.diff(a, b) for a, b in combinations(chosen, 2))
        return (1 - self.lam) * sum(self.conf[c] for c in chosen) / self.n + (2 * self.lam / (self.k - 1) * spread if self.k > 1 else 0.0)


def ranked(scores: Scores, names: Iterable[str]) -> list[tuple[float, str, str]]:
    """Pairs, best first; ties by name."""
    return sorted(((scores.pair(a, b), a, b) for a, b in combinations(sorted(names), 2)), key=lambda t: (-round(t[0], 12), t[1], t[2]))


def trimmed(scores: Scores, queue: list[tuple[str, str]]) -> list[str]:
    """The queue's rules; if k is odd, the one whose leaving costs least goes from the weakest pair."""
    names = [r for p in queue for r in p]
    if len(names) > scores.k:
        weakest = min(queue, key=lambda p: (round(scores.pair(*p), 12), p))
        out = max(weakest, key=lambda r: (round(scores.objective([n for n in names if n != r]), 12), r))
        names.remove(out)
    return names


def best_one(scores: Scores, names: Iterable[str]) -> list[str]:
    return [max(sorted(names), key=lambda r: scores.conf[r])] if names else []


def greedy(scores: Scores, names: Iterable[str]) -> list[str]:
    """Best disjoint pairs over a complete set; at least half of the best objective."""
    names = sorted(names)
    if scores.k == 1:
        return best_one(scores, names)
    if len(names) <= scores.k:
        return names
    queue, used = [], set()
    for _, a, b in ranked(scores, names):
        if len(queue) < -(-scores.k // 2) and not {a, b} & used:
            queue.append((a, b))
            used |= {a, b}
    return trimmed(scores, queue)


def exact(scores: Scores, names: Iterable[str]) -> list[str]:
    """The best set by enumeration; for small sets only."""
    names = sorted(names)
    if scores.k == 1:
        return best_one(scores, names)
    return list(max(combinations(names, min(scores.k, len(names))), key=lambda c: round(scores.objective(c), 12), default=()))


@dataclass
class Queue:
    """Disjoint pairs of rules, kept up as rules arrive.

    partner: "outside_queue" pairs a new rule only with rules that were in no pair when the update
    began; "any" may also dissolve the weakest pair and pair with one of its members."""

    scores: Scores
    partner: str = "any"
    pairs: list[tuple[str, str]] = field(default_factory=list)

    @property
    def room(self) -> int:
        return -(-self.scores.k // 2)

    def used(self) -> set[str]:
        return {r for p in self.pairs for r in p}

    def weakest(self) -> tuple[float, tuple[str, str]]:
        return min((round(self.scores.pair(*p), 12), p) for p in self.pairs)

    def update(self, fresh: Iterable[str], known: Iterable[str]) -> None:
        """fresh: this round's rules; known: all rules so far, the fresh ones included."""
        fresh, known = sorted(fresh), sorted(set(known) | set(fresh))
        barred = self.used() if self.partner == "outside_queue" else set()
        while len(self.pairs) < self.room:
            free = [n for n in fresh if n not in self.used()]
            pairs = ranked(self.scores, free)
            if not pairs:
                free = [n for n in known if n not in self.used()]
                pairs = [p for p in ranked(self.scores, free)]
            if not pairs:
                return
            self.pairs.append(pairs[0][1:])
        improved = True
        while improved:  # each new pair raises the queue's weakest score or sum, so this ends
            improved = False
            floor, weak = self.weakest()
            taken = (self.used() - set(weak)) | barred
            options = [(round(self.scores.pair(a, b), 12), *sorted((a, b))) for a in fresh if a not in taken for b in known if b != a and b not in taken]
            if options:
                score, a, b = max(options, key=lambda t: (t[0], [-ord(c) for c in t[1] + "|" + t[2]]))
                if score > floor:
                    self.pairs[self.pairs.index(weak)] = (a, b)
                    improved = True

    def chosen(self) -> list[str]:
        return trimmed(self.scores, self.pairs)


@dataclass
class Bounds:
    """Upper bounds of what rules can become; bound="safe" also counts on the unborn children of other rules."""

    scores: Scores
    upper: dict[str, float]
    bound: str = "safe"

    def pair_bound(self, a: float, b: float) -> float:
        w = max(1, self.scores.k - 1)
        return (1 - self.scores.lam) / (self.scores.n * w) * (a + b) + 2 * self.scores.lam / w

    def reduce(self, floor: float, known: set[str], fresh: set[str], keep: set[str]) -> tuple[set[str], set[str]]:
        """(rules that still can pair, fresh rules worth extending), repeated until nothing changes; keep: rules in the queue."""
        known, fresh = set(known), set(fresh)
        while True:
            future = max((self.upper.get(r, 0.0) for r in fresh), default=0.0)
            top = max((self.scores.conf[r] for r in known), default=0.0)
            partner = max(top, future) if self.bound == "safe" else top
            new_known = {r for r in known if r in keep or self.pair_bound(self.scores.conf[r], max(future, top if self.bound == "safe" else future)) > floor + 1e-12}
            new_fresh = {r for r in fresh if self.pair_bound(self.upper.get(r, 0.0), partner) > floor + 1e-12}
            if (new_known, new_fresh) == (known, fresh):
                return known, fresh
            known, fresh = new_known, new_fresh
