"""Mixing sources to target weights by soft membership.

A naive Bayes classifier learned from the labels table gives each document a posterior over domains:
`toxic`, `good` and `poor`. Rates r >= 0 of the documents are then fitted so that the expected tokens
of each domain, sum r * n * p, match the targets. The fit is least squares by projected gradient, from rates of 1: the
gradient of a document is p . g with one number g for each domain, so the steps are summed in g and the rates are
projected on their bounds anew each time, r = max(0, 1 - p . g). Each step is scaled by the Gram matrix of the
documents that are between their bounds, and a line search keeps it from overshooting; it goes on until the
targets are met. So the rates are also as near to 1 as the targets let them be. Each step is one aggregation of a
few sums over a narrow table.

The posteriors are calibrated: a part of the labelled sample, kept apart from the counts, gives a temperature and an
offset for each domain.

Terms are the first letters of the distinct words, hashed to buckets, and binned shares of capitals, symbols
and distinct words. The classifier learns from a bounded sample of labelled rows (`bound`); its
table of weights has a fixed size. All on the main path is DataFrame functions.

Defined results: a null or empty text has no tokens, the prior as posterior, and its rate, which moves no tokens, is that
of its posterior; repeated rows have equal rates; an empty table gives an empty one; without
labels every posterior is even; a target that no document can serve is left unmet, with a warning
that gives the residuals.
"""

from __future__ import annotations

import json
import math
import warnings

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trajengine.llm.common import labelled_sample, release, settle

DOMAINS = ("good", "poor", "toxic")
#: Shares of the tokens, as the default target.
TARGETS = {"good": 0.92, "poor": 0.06, "toxic": 0.02}
SAMPLE_ROWS = 5_000
BUCKETS = 8_192
PREFIX = 5


def with_terms(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs without text_col, with n_tokens and the buckets of its terms."""
    others = [c for c in docs.columns if c != text_col]
    text = F.coalesce(F.col(text_col), F.lit(""))
    cut = docs.select(*others, text.alias("__text"), F.array_remove(F.split(F.lower(text), r"[\x20\x09-\x0D]+"), "").alias("__w"))
    words = F.array_distinct(F.transform("__w", lambda w: F.substring(w, 1, PREFIX)))
    share = lambda a, b: F.least(F.lit(9), F.floor(10 * a / F.greatest(b, F.lit(1))).cast("int"))
    size = F.length("__text")
    capitals = share(F.length(F.regexp_replace("__text", "[^A-Z]+", "")), size)
    symbols = share(10 * F.length(F.regexp_replace("__text", "[^#*$%&|<>!]+", "")), size)
    made = cut.select(*others, F.size("__w").cast("long").alias("n_tokens"), words.alias("__d"), capitals.alias("__c"), symbols.alias("__s"))
    fresh = share(F.size("__d"), F.col("n_tokens"))
    room = BUCKETS - 30
    hashed = F.transform("__d", lambda w: F.pmod(F.hash(w), F.lit(room)))
    return made.select(*others, "n_tokens", F.when(F.col("n_tokens") > 0, F.concat(hashed, F.array(room + F.col("__c"), room + 10 + F.col("__s"), room + 20 + fresh))).otherwise(F.array().cast("array<int>")).alias("terms"))


class SoftDomains:
    """Log weights of each bucket for each domain, and the priors."""

    def __init__(self, weights: dict[str, list[float]], priors: dict[str, float]):
        self.weights, self.priors = weights, priors
        self.temperature, self.offsets = 1.0, [0.0] * len(DOMAINS)

    def scores(self, made: DataFrame) -> DataFrame:
        """made without its terms, with the log likelihood __l<k> of each domain."""
        literal = lambda values, kind: F.from_json(F.lit(json.dumps(values)), f"array<{kind}>")
        flat = literal([round(x, 4) for d in DOMAINS for x in self.weights[d]], "double")
        known = F.filter("terms", lambda t: F.get(literal(self.used(), "boolean"), t))
        step = lambda a, t: F.array(*(a[k] + F.get(flat, t + k * BUCKETS) for k in range(len(DOMAINS))))
        start = F.array(*(F.lit(self.priors[d]) for d in DOMAINS))
        others = [c for c in made.columns if c != "terms"]
        # Each stage is used more than once by the next, so none is computed again.
        logs = made.select(*others, F.aggregate(known, start, step).alias("__l"))
        return logs.select(*others, *(F.get("__l", F.lit(k)).alias(f"__l{k}") for k in range(len(DOMAINS))))

    def posteriors(self, made: DataFrame) -> DataFrame:
        """made without its terms, with one column for each domain; they sum to 1."""
        others = [c for c in made.columns if c != "terms"]
        logs = self.scores(made).select(*others, *((F.col(f"__l{k}") * self.temperature + o).alias(f"__l{k}") for k, o in enumerate(self.offsets)))
        top = F.greatest(*(f"__l{k}" for k in range(len(DOMAINS))))
        each = logs.select(*others, *(F.exp(F.greatest(F.col(f"__l{k}") - top, F.lit(-60.0))).alias(f"__e{k}") for k in range(len(DOMAINS))))
        whole = sum((F.col(f"__e{k}") for k in range(1, len(DOMAINS))), F.col("__e0"))
        return each.select(*others, *((F.col(f"__e{k}") / whole).alias(f"p_{d}") for k, d in enumerate(DOMAINS)))

    def used(self) -> list[bool]:
        return [any(self.weights[d][b] for d in DOMAINS) for b in range(BUCKETS)]


def domain_of(quality: Column, toxic: Column) -> Column:
    return F.when(toxic == 1, "toxic").when(quality == 1, "good").when(quality == 0, "poor")


def calibration(rows: list[tuple[int, list[float]]], rounds: int = 400) -> tuple[float, list[float]]:
    """Temperature and offsets that make scores * temperature + offsets the likeliest logits of the labels."""
    y = np.array([k for k, _ in rows])
    x = np.array([xs for _, xs in rows])
    x = x - x.max(1, keepdims=True)
    scale = np.abs(x).max() or 1.0
    x, mine = x / scale, np.eye(len(DOMAINS))[y]
    temperature, offsets = 0.1 * scale, np.zeros(len(DOMAINS))
    for _ in range(rounds):
        z = temperature * x + offsets
        p = np.exp(z - z.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        mean = (p * x).sum(1, keepdims=True)
        # Half a Newton step in each coordinate, with the ridge of a weak prior.
        step = (((mine - p) * x).sum() - 0.01 * temperature) / ((p * (x - mean) ** 2).sum() + 0.01) / 2
        temperature = max(1e-3, temperature + float(np.clip(step, -0.5 * temperature, temperature)))
        lean = ((mine - p).sum(0) - 0.1 * offsets) / ((p * (1 - p)).sum(0) + 0.1) / 2
        offsets = offsets + np.clip(lean, -1, 1)
        if abs(step) < 1e-6 * temperature and np.abs(lean).max() < 1e-6:
            break
    return float(temperature / scale), offsets.tolist()


def learn(docs: DataFrame, labels: DataFrame, bound: int = SAMPLE_ROWS, evidence: float = 4.0) -> SoftDomains:
    """Counts rows of each domain by bucket; buckets without evidence for any domain get no weight.

    A third of the sample is kept for the calibration of what the others teach.
    """
    code = F.when(F.col("toxic") == 1, 2).when(F.col("quality") == 1, 0).when(F.col("quality") == 0, 1)
    sample = labelled_sample(docs, labels.select("doc_id", code.alias("domain")), "domain", bound, 7)
    sampled = settle(with_terms(sample).withColumn("apart", F.pmod(F.xxhash64("terms", F.lit(7)), F.lit(3)) == 0), "terms")
    made = sampled.where("not apart")
    totals = {r["label"]: r["n"] for r in made.groupBy("label").agg(F.count(F.lit(1)).alias("n")).collect()}
    n = [totals.get(k, 0) for k in range(len(DOMAINS))]
    everything = sum(n)
    weights = {d: [0.0] * BUCKETS for d in DOMAINS}
    priors = {d: math.log((n[k] + 1) / (everything + len(DOMAINS))) for k, d in enumerate(DOMAINS)}
    counts = made.select("label", F.explode(F.array_distinct("terms")).alias("b")).groupBy("b").agg(*(F.sum((F.col("label") == k).cast("long")).alias(f"n{k}") for k in range(len(DOMAINS))))
    for r in counts.collect():  # at most BUCKETS rows
        seen = [r[f"n{k}"] for k in range(len(DOMAINS))]
        total = sum(seen)
        if total < 5:
            continue
        strong = False
        for k in range(len(DOMAINS)):
            a, b = seen[k] + 0.5, total - seen[k] + 0.5
            c, d = n[k] - seen[k] + 0.5, everything - n[k] - total + seen[k] + 0.5
            strong |= abs(math.log(a * d / (b * c))) > evidence * math.sqrt(1 / a + 1 / b + 1 / c + 1 / d)
        if strong:
            for k, name in enumerate(DOMAINS):
                weights[name][r["b"]] = math.log((seen[k] + 0.5) / (n[k] + 1.0))
    model = SoftDomains(weights, priors)
    # A few numbers for each row of the bounded sample.
    rows = [(r["label"], [r[f"__l{k}"] for k in range(len(DOMAINS))]) for r in model.scores(sampled.where("apart and n_tokens > 0").drop("apart")).collect()]
    if len({y for y, _ in rows}) > 1:
        model.temperature, model.offsets = calibration(sorted(rows))
    release(sampled)
    return model


def _solve(matrix: list[list[float]], right: list[float]) -> list[float]:
    """A small linear system by elimination, with a ridge that keeps it regular."""
    n = len(right)
    ridge = 1e-9 * max(1.0, sum(matrix[i][i] for i in range(n)))
    rows = [[*matrix[i][:i], matrix[i][i] + ridge, *matrix[i][i + 1 :], right[i]] for i in range(n)]
    for i in range(n):
        top = max(range(i, n), key=lambda k: abs(rows[k][i]))
        rows[i], rows[top] = rows[top], rows[i]
        for k in range(n):
            if k != i:
                f = rows[k][i] / rows[i][i]
                rows[k] = [a - f * b for a, b in zip(rows[k], rows[i], strict=True)]
    return [rows[i][n] / rows[i][i] for i in range(n)]


def floor_column(keep: float | None) -> Column:
    """The least rate: 1 for documents that are good with a posterior of `keep` or more, else 0."""
    return F.lit(0.0) if keep is None else F.when(F.col("p_good") >= keep, 1.0).otherwise(0.0)


def rate_column(g: list[float], most: float | None = None, keep: float | None = None) -> Column:
    """The rate 1 - p . g, projected on its bounds."""
    rate = F.greatest(floor_column(keep), 1 - sum((F.col(f"p_{d}") * F.lit(float(x)) for d, x in zip(DOMAINS, g, strict=True)), F.lit(0.0)))
    return rate if most is None else F.least(F.lit(float(most)), rate)


#: Weight of the squares of g against the tokens: bounds it where the targets cannot be met.
RIDGE = 1e-7
#: Lengths that one line search tries at once.
LENGTHS = (1.0, 0.5, 0.2, 0.04)


def fit_rates(members: DataFrame, targets: dict[str, float], budget: float | None = None, tolerance: float = 1e-4, most: float | None = None, keep: float | None = None, rounds: int = 200) -> tuple[list[float], dict[str, float]]:
    """g for rate_column(), and the residual of each domain as a share of all tokens wanted.

    members: (n_tokens, p_*). targets are shares of `budget` times all tokens there are (default 1); most bounds the rates, so
    that no document is repeated without end for a domain that hardly occurs, and keep is that of floor_column().
    Of all rates that meet the targets they are the nearest to 1 in squares weighted by tokens. Warns where a residual
    exceeds the tolerance.
    """
    n = F.col("n_tokens").cast("double")
    fitted = [k for k, d in enumerate(DOMAINS) if d in targets]
    places = [(i, j) for i in fitted for j in fitted if i <= j]
    total = members.agg(F.coalesce(F.sum(n), F.lit(0.0)).alias("all")).first()["all"]
    whole = total * (budget or 1.0)
    if not total:
        return [0.0] * len(DOMAINS), {}
    share = sum(targets.values())
    wanted = {k: whole * targets[DOMAINS[k]] / share for k in fitted}

    def measure(tried: list[list[float]]) -> list[tuple[float, list[float], list[list[float]]]]:
        """For each g the objective of its line, tokens of each domain, and Gram matrix of the documents inside the bounds."""
        # As an array the numbers are no part of the generated code, which so is compiled once.
        flat = F.from_json(F.lit(json.dumps([x for g in tried for x in g])), "array<double>")
        free = [1 - sum((F.col(f"p_{DOMAINS[k]}") * F.get(flat, F.lit(c * len(DOMAINS) + k)) for k in fitted), F.lit(0.0)) for c in range(len(tried))]
        made = members.select("n_tokens", floor_column(keep).alias("__low"), *(f"p_{DOMAINS[k]}" for k in fitted), *(f.alias(f"__f{c}") for c, f in enumerate(free)))
        sums = []
        for c in range(len(tried)):
            f, low = F.col(f"__f{c}"), F.col("__low")
            rate = F.greatest(low, f if most is None else F.least(F.lit(float(most)), f))
            # The integral of the rate; beyond a bound it goes on in a line.
            sums.append(F.sum(n * rate * (f - rate / 2)).alias(f"v{c}"))
            sums += [F.sum(n * rate * F.col(f"p_{DOMAINS[k]}")).alias(f"t{c}_{k}") for k in fitted]
            inside = F.when((f >= low) if most is None else (f >= low) & (f <= float(most)), n).otherwise(0.0)
            sums += [F.sum(inside * F.col(f"p_{DOMAINS[i]}") * F.col(f"p_{DOMAINS[j]}")).alias(f"g{c}_{i}{j}") for i, j in places]
        r = made.agg(*sums).first()
        out = []
        for c, g in enumerate(tried):
            value = r[f"v{c}"] + sum(g[k] * wanted[k] + RIDGE * whole * g[k] ** 2 / 2 for k in fitted)
            matrix = [[r[f"g{c}_{min(i, j)}{max(i, j)}"] + RIDGE * whole * (i == j) for j in fitted] for i in fitted]
            out.append((value, [r[f"t{c}_{k}"] for k in fitted], matrix))
        return out

    at = [0.0] * len(DOMAINS)
    value, got, matrix = measure([at])[0]
    for _ in range(rounds):
        left = [x - wanted[k] - RIDGE * whole * at[k] for k, x in zip(fitted, got, strict=True)]
        if max(map(abs, left)) <= 0.01 * tolerance * whole:
            break
        step = [0.0] * len(DOMAINS)
        for k, x in zip(fitted, _solve(matrix, left), strict=True):
            step[k] = x
        slope = sum(x * step[k] for k, x in zip(fitted, left, strict=True))
        for shrink in (1.0, 0.02, 0.0004):
            sizes = [shrink * x for x in LENGTHS]
            tried = [[a + size * x for a, x in zip(at, step, strict=True)] for size in sizes]
            tests = measure(tried)
            good = [i for i, size in enumerate(sizes) if tests[i][0] <= value - 1e-4 * size * slope]
            if good:
                break
        else:
            break  # as near as numbers get
        at, (value, got, matrix) = tried[good[0]], tests[good[0]]
    residual = {DOMAINS[k]: (x - wanted[k]) / whole for k, x in zip(fitted, got, strict=True)}
    if max(map(abs, residual.values())) > tolerance:
        warnings.warn(f"mixing: targets not met, residual shares {residual}", stacklevel=2)
    return at, residual


def memberships(docs: DataFrame, model: SoftDomains, text_col: str = "text") -> DataFrame:
    """docs without text_col, with n_tokens and a posterior p_<domain> for each domain."""
    return model.posteriors(with_terms(docs, text_col))


def document_rates(docs: DataFrame, labels: DataFrame, targets: dict[str, float] | None = None, labelled: DataFrame | None = None, budget: float | str | None = None, most: float | None = None, keep: float | None = None) -> DataFrame:
    """(doc_id, n_tokens, p_*, rate) for each row of (doc_id, text).

    labelled: where the labels' texts are, if not in docs. budget="good" is the one that leaves the good tokens as many as
    they are.
    """
    model = learn(docs if labelled is None else labelled, labels)
    targets = targets or TARGETS
    members = settle(memberships(docs.select("doc_id", "text"), model), "members")
    if budget == "good":
        n = F.col("n_tokens").cast("double")
        now = members.agg(F.sum(n * F.col("p_good")).alias("good"), F.sum(n).alias("all")).first()
        budget = now["good"] / now["all"] * sum(targets.values()) / targets["good"] if now["all"] else None
    g, _ = fit_rates(members, targets, budget, most=most, keep=keep)
    return members.withColumn("rate", rate_column(g, most, keep))


def apply_rates(docs: DataFrame, rates: DataFrame, salt: int = 7) -> DataFrame:
    """docs with each row repeated or left out so that its expected number of rows is its rate.

    The fraction is decided by a hash of the id, the same in every run. A row whose id is null stays. Rows of one id all go by
    the least of their rates.
    """
    spare = F.pmod(F.xxhash64("doc_id", F.lit(salt)), F.lit(1 << 30)) / F.lit(float(1 << 30))
    copies = F.when(F.col("doc_id").isNull(), 1).otherwise(F.floor(F.col("rate") + spare).cast("int"))
    asked = rates.groupBy(F.col("doc_id").alias("__id")).agg(F.min(copies).alias("__copies"))
    joined = docs.join(asked, F.col("doc_id").eqNullSafe(F.col("__id")))
    return joined.where("__copies > 0").withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__copies")))).select(*docs.columns)
