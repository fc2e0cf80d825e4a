"""Mixing documents to target domain weights by soft membership, inside Spark SQL.

A naive Bayes classifier over bucketed surface measures, fitted on a labelled table, gives each document a posterior over
domains. Nonnegative rates (expected copies of a document) are then fitted so that the expected tokens of every domain,
sum of rate * tokens * posterior, meet their targets: projected gradient steps on the sum of squared relative errors, with
momentum that starts anew where the error grew. A step moves a rate by its posterior times the domains' errors, so rates are
functions of the steps taken so far and of the document's posterior alone; a step's cost is one small aggregate over
distinct posteriors, which keep their rate from time to time. What was asked and what was reached is in Fitted.
A domain is a class of a labelled column: of the given tables, labels.quality or both of its columns together;
documents.source is known for every document, so it needs no soft membership. A document gets floor(rate) copies and one more with probability of the rest, by a hash of its doc_id.

Defined results: a null or empty text has no token and keeps the rate of its posterior; labels without a document, null
labels and labels outside the domains are not used; without any usable label posteriors are uniform and rates 1;
domains without expected tokens or with a target of 0 weigh nothing in the fit; repeated rows are mixed each, alike;
a null doc_id has the hash of null; an empty table gives an empty result.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hotregion.llm.native_text import let, occurrences, word_array
from hotregion.llm.shared import Staged

LEVELS = 24
#: Steps at most (a safeguard), the relative error that ends them, and after how many steps that gain less than a share they end as well.
STEPS, CLOSE, PATIENCE, GAIN = 400, 1e-4, 10, 1e-4
#: Steps between two tables of rates; none is replayed more often in the fit.
REPLAYED = 16


def surface(text: Column) -> Column:
    """Struct of n_tokens and f, an array of bucket numbers under LEVELS."""

    def of(words: Column) -> Column:
        n = F.size(words)
        chars = F.length(F.array_join(words, ""))
        share = lambda x, parts: F.floor(x * parts / F.greatest(n, F.lit(1)))
        f = [
            F.floor(F.log2(n + 1.0)),
            share(chars, 2),
            F.when(occurrences(text, "#*$%&|<>") == 0, F.lit(0)).otherwise(1 + share(occurrences(text, "#*$%&|<>"), 4)),
            share(occurrences(text, "A-Z"), 4),
            share(F.size(F.array_distinct(words)), 20),
            share(occurrences(text, "!"), 4),
        ]
        return F.struct(n.cast("long").alias("n_tokens"), F.array(*(F.least(x, F.lit(LEVELS - 1)).cast("int") for x in f)).alias("f"))

    return let(word_array(text), of)


def described(docs: DataFrame) -> DataFrame:
    """doc_id, n_tokens, f."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), surface(F.col("text").cast("string")).alias("s")).select("doc_id", "s.n_tokens", "s.f")


def fit_posterior(measured: DataFrame, labels: DataFrame, domain: Column, domains: list[str]) -> Column | None:
    """Array expression over column f: the posterior of each domain. labels has doc_id; domain is an expression over its columns."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), domain.cast("string").alias("domain")).where(F.col("domain").isin(domains))
    both = measured.join(known, "doc_id")
    rows = both.select("domain", F.posexplode("f").alias("i", "level")).groupBy("domain", "i", "level").count().collect()  # at most domains * measures * LEVELS
    if not rows:
        return None
    size = 1 + max(r["i"] for r in rows)
    seen = {d: [[1.0] * LEVELS for _ in range(size)] for d in domains}
    total = dict.fromkeys(domains, 1.0)
    for d, i, level, n in rows:
        seen[d][i][level] += n
        if i == 0:
            total[d] += n
    every = sum(total.values())
    logs = []
    for d in domains:
        parts = [F.lit(math.log(total[d] / every))]
        for i in range(size):
            whole = sum(seen[d][i])
            parts.append(F.array(*(F.lit(math.log(x / whole)) for x in seen[d][i]))[F.col("f")[i]])
        logs.append(sum(parts[1:], parts[0]))

    def normal(x: Column) -> Column:
        top = F.array_max(x)
        return let(F.transform(x, lambda v: F.exp(v - top)), lambda e: F.transform(e, lambda v: v / F.aggregate(e, F.lit(0.0), lambda a, b: a + b)))

    return let(F.array(*logs), normal)


Step = tuple[list[float], float]  # a posterior's weights in the move, and the momentum before it


def state_after(posterior: Column, steps: list[Step], most: float, start: Column | None = None) -> Column:
    """Struct of the rate r and that before the last step; a rate starts at 1 and stays between 0 and most."""
    state = F.struct(F.lit(1.0).alias("r"), F.lit(1.0).alias("prev")) if start is None else start
    if not steps:
        return state
    taken = F.array(*(F.struct(F.array(*(F.lit(float(x)) for x in e)).alias("e"), F.lit(float(beta)).alias("beta")) for e, beta in steps))

    def move(s: Column, step: Column) -> Column:
        pull = F.aggregate(F.zip_with(posterior, step["e"], lambda p, e: p * e), F.lit(0.0), lambda a, b: a + b)
        new = F.least(F.greatest(s["r"] + step["beta"] * (s["r"] - s["prev"]) - pull, F.lit(0.0)), F.lit(float(most)))
        return F.struct(new.alias("r"), s["r"].alias("prev"))

    return F.aggregate(taken, state, move)


def rate_of(posterior: Column, steps: list[Step], most: float) -> Column:
    return state_after(posterior, steps, most)["r"]


@dataclass
class Fitted:
    """The rates' steps, and for each domain the expected tokens there were, were asked for and were reached."""

    domains: list[str]
    there: list[float] = field(default_factory=list)
    target: list[float] = field(default_factory=list)
    reached: list[float] = field(default_factory=list)
    steps: list[Step] = field(default_factory=list)

    def off(self) -> float:
        """The largest relative distance from a target."""
        return max((abs(r - t) / t for r, t in zip(self.reached, self.target) if t > 0), default=0.0)


def fit_rates(mass: DataFrame, domains: list[str], weights: list[float], budget: float | None, most: float, slack: float, whole: int | None, staged: Staged) -> Fitted:
    """Rates for rows (p, tokens) of posteriors with the tokens of all documents that have them.

    budget: expected tokens of the mixture; None: slack times as many as the scarcest domain allows without repeating it, or
    as the domain with number `whole` has for its weight. A slack above 1 with most = 1 keeps that domain's documents (its
    target is then out of reach on purpose). Targets that most or the posteriors' overlap puts out of reach are missed; Fitted tells.
    """
    k = len(weights)
    sums = mass.agg(*(F.sum(F.col("tokens") * F.col("p")[i]).alias(f"t{i}") for i in range(k)), *(F.sum(F.col("tokens") * F.col("p")[i] * F.col("p")[j]).alias(f"g{i}_{j}") for i in range(k) for j in range(k))).first()
    there = [float(sums[f"t{i}"] or 0) for i in range(k)]
    share = [w / sum(weights) for w in weights]
    used = [i for i in range(k) if share[i] > 0 and there[i] > 0]
    if not used:
        return Fitted(domains, there, [0.0] * k, there)
    if budget is None:
        budget = slack * min(there[i] / share[i] for i in ([whole] if whole in used else used))
    target = [share[i] * budget for i in range(k)]
    # The largest row sum of the scaled Gram matrix bounds the curvature.
    bend = max(sum(float(sums[f"g{i}_{j}"] or 0) / (target[i] * target[j]) for j in used) for i in used)
    fitted = Fitted(domains, there, target, there)
    held, recent = mass.select("tokens", "p", F.struct(F.lit(1.0).alias("r"), F.lit(1.0).alias("prev")).alias("s")), []
    momentum, last, best, since = 1.0, math.inf, math.inf, 0

    def errors(totals: list[float]) -> list[float]:
        return [(totals[i] - target[i]) / target[i] if i in used else 0.0 for i in range(k)]

    for _ in range(STEPS):
        after = (1 + math.sqrt(1 + 4 * momentum**2)) / 2
        beta = (momentum - 1) / after
        now = held.select("tokens", "p", state_after(F.col("p"), recent, most, F.col("s")).alias("s"))
        ahead = F.col("s.r") + beta * (F.col("s.r") - F.col("s.prev"))
        got = [float(x or 0) for x in now.agg(*(F.sum(F.col("tokens") * F.col("p")[i] * r) for r in (F.col("s.r"), ahead) for i in range(k))).first()]
        fitted.reached = got[:k]
        squares = sum(e * e for e in errors(got[:k]))
        if squares < best * (1 - GAIN):
            best, since = squares, 0
        else:
            since += 1
        if fitted.off() < CLOSE or since >= PATIENCE:
            break
        if squares > last:  # no momentum from here
            after, beta, got[k:] = 1.0, 0.0, got[:k]
        momentum, last = after, squares
        step = ([e / target[i] / bend if i in used else 0.0 for i, e in enumerate(errors(got[k:]))], beta)
        fitted.steps.append(step)
        recent.append(step)
        if len(recent) == REPLAYED:
            held, recent = staged.write(held.select("tokens", "p", state_after(F.col("p"), recent, most, F.col("s")).alias("s"))), []
    return fitted


def mix(docs: DataFrame, labels: DataFrame, domain: Column, weights: dict[str, float], budget: float | None = None, most: float = 4.0, slack: float = 1.0, seed: int = 11, whole: str | None = None) -> DataFrame:
    """doc_id, n_tokens, posterior, rate, copies of every row of docs. whole: the domain that the budget is made for."""
    return mixed(docs, labels, domain, weights, budget, most, slack, seed, whole)[0]


def mixed(docs: DataFrame, labels: DataFrame, domain: Column, weights: dict[str, float], budget: float | None = None, most: float = 4.0, slack: float = 1.0, seed: int = 11, whole: str | None = None) -> tuple[DataFrame, Fitted]:
    """What mix returns, and what was asked and reached."""
    staged = Staged(docs.sparkSession, "mix")
    measured = staged.write(described(docs))
    posterior, fitted = fit(measured, staged, labels, domain, weights, budget, most, slack, whole)
    out = measured.withColumn("posterior", posterior).withColumn("rate", rate_of(F.col("posterior"), fitted.steps, most))
    return out.select("doc_id", "n_tokens", "posterior", "rate", copies(seed).alias("copies")), fitted


def fit(measured: DataFrame, staged: Staged, labels: DataFrame, domain: Column, weights: dict[str, float], budget: float | None, most: float, slack: float, whole: str | None) -> tuple[Column, Fitted]:
    """Expression for the posterior, over column f, and the rates' steps."""
    domains = list(weights)
    posterior = fit_posterior(measured, labels, domain, domains)
    if posterior is None:
        return F.array(*(F.lit(1.0 / len(domains)) for _ in domains)), Fitted(domains)
    # one row for each set of bucket numbers met
    mass = staged.write(measured.groupBy("f").agg(F.sum("n_tokens").alias("tokens")).select("tokens", posterior.alias("p")).where("tokens > 0"))
    return posterior, fit_rates(mass, domains, list(weights.values()), budget, most, slack, domains.index(whole) if whole in domains else None, staged)


def copies(seed: int, doc_id: str = "doc_id") -> Column:
    """floor(rate), and one more with probability of the rest, by a hash of the document's number."""
    chance = F.xxhash64(F.col(doc_id).cast("long"), F.lit(seed)).bitwiseAND(F.lit((1 << 52) - 1)) / float(1 << 52)
    return (F.floor("rate") + (chance < F.col("rate") - F.floor("rate")).cast("long")).cast("long")


#: Weights of the labelled quality classes in the mixture.
WEIGHTS = {"1": 0.95, "0": 0.05}


def quality() -> Column:
    return F.col("quality").cast("string")


def repeated_to_targets(docs: DataFrame, labels: DataFrame, domain: Column, weights: dict[str, float], budget: float | None = None, most: float = 1.0, slack: float = 1.0, seed: int = 11, whole: str | None = None) -> DataFrame:
    """docs with each row as often as its copies say, columns as they were. With the default most, rows are kept once or not at all."""
    staged = Staged(docs.sparkSession, "mix")
    posterior, fitted = fit(staged.write(described(docs)), staged, labels, domain, weights, budget, most, slack, whole)
    # Measured again where it is scanned, so that no text is moved; the row travels as one column, apart from the measures. A
    # number that isn't the same every time keeps the filter on copies above the measure, which would else be put into it, many times.
    own = docs.select(F.struct(*(docs[c] for c in docs.columns)).alias("row"), surface(docs["text"].cast("string")).alias("s"), F.monotonically_increasing_id().alias("at")).select("row", "at", "s.f")
    rated = own.select("row", "at", let(posterior, lambda p: rate_of(p, fitted.steps, most)).alias("rate")).select("row", "at", copies(seed, "row.doc_id").alias("copies"))
    return rated.where("copies > 0 and at >= 0").select("row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies")))).select("row.*")
