"""Quality rules: decision lists learned by sequential covering.

Each document has a few interpretable statistics. From labelled rows, rules of the form
"statistic beyond threshold and ... -> drop" are grown one condition at a time by information gain, pruned
on rows kept apart, and taken while they stay precise; the rows a rule covers leave before the next is
grown. The list becomes one ordered Spark conditional expression.

The rows that the list learns from are a bounded sample of labelled rows (`bound`); Spark bins them, and
only counts of bins reach the driver. Everything else is DataFrame functions over whole texts, one
pass, no shuffle.

Defined results: a null or empty text has no words and zero statistics, and so fails the base rule; repeated
rows get equal verdicts; without labels of both kinds the list is empty and only the base rule decides.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trajengine.llm.common import WORD_GAP, labelled_sample, settle

SAMPLE_ROWS = 5_000
BINS = 16
SYMBOLS = "[#*$%&|<>]"


def statistics(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs without text_col, with the statistics of its text."""
    others = [c for c in docs.columns if c != text_col]
    text = F.coalesce(F.col(text_col), F.lit(""))
    base = docs.select(*others, text.alias("__text"), F.array_remove(F.split(text, WORD_GAP), "").alias("__w"))
    n = F.size("__w")
    triples = F.transform(F.sequence(F.lit(1), n - 2), lambda i: F.struct(F.xxhash64(F.element_at("__w", i), F.element_at("__w", i + 1), F.element_at("__w", i + 2)).alias("h"), i.alias("i")))
    lines = F.filter(F.split("__text", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    count = lambda pattern: F.length(F.regexp_replace("__text", pattern, "")).cast("long")
    counted = base.select(
        *others,
        n.cast("long").alias("n_words"),
        count(WORD_GAP).alias("word_chars"),
        count("[^#*$%&|<>]+").alias("n_symbols"),
        count("[^A-Z]+").alias("n_upper"),
        (F.size(lines) - F.size(F.array_distinct(lines))).cast("long").alias("n_dup_lines"),
        F.when(n >= 3, F.sort_array(triples)).alias("__s"),
    )
    # Windows that are equal lie side by side; those with an equal neighbour are found twice or more.
    same = lambda e, j: F.coalesce(F.get(F.col("__s"), j)["h"] == e["h"], F.lit(False))
    twice = F.filter("__s", lambda e, i: same(e, i + 1) | ((i > 0) & same(e, i - 1)))
    places = counted.withColumn("__p", F.sort_array(F.transform(twice, lambda e: e["i"])))
    start = F.struct(F.lit(0).alias("n"), F.lit(-3).alias("last"))
    covered = F.aggregate("__p", start, lambda a, p: F.struct((a["n"] + F.least(F.lit(3), p - a["last"])).alias("n"), p.alias("last")), lambda a: a["n"])
    return places.withColumn("n_repeat_words", F.coalesce(covered, F.lit(0)).cast("long")).drop("__s", "__p")


#: Features a rule may test, from the statistics.
def features() -> dict[str, Column]:
    n = F.greatest(F.col("n_words"), F.lit(1))
    return {
        "n_words": F.col("n_words").cast("double"),
        "word_length": F.col("word_chars") / n,
        "symbols_a_word": F.col("n_symbols") / n,
        "upper_share": F.col("n_upper") / F.greatest(F.col("word_chars"), F.lit(1)),
        "dup_lines": F.col("n_dup_lines").cast("double"),
        "repeat_share": F.col("n_repeat_words") / n,
    }


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


@dataclass(frozen=True)
class Condition:
    feature: str
    above: bool
    threshold: float

    def column(self) -> Column:
        value = features()[self.feature]
        return value > self.threshold if self.above else value <= self.threshold

    def __str__(self) -> str:
        return f"{self.feature} {'>' if self.above else '<='} {self.threshold:.6g}"


@dataclass
class DecisionList:
    """Ordered rules, each a conjunction that drops what it covers."""

    rules: list[tuple[Condition, ...]] = field(default_factory=list)

    def keeps(self) -> Column:
        """True where no rule covers the row."""
        out = None
        for rule in self.rules:
            both = rule[0].column()
            for c in rule[1:]:
                both = both & c.column()
            out = F.when(both, F.lit(False)) if out is None else out.when(both, F.lit(False))
        return F.lit(True) if out is None else out.otherwise(F.lit(True))

    def __str__(self) -> str:
        return "\n".join(f"{i}. drop if " + " and ".join(map(str, r)) for i, r in enumerate(self.rules, 1)) or "no rule"


#: A cell: bins of the features, then rows to keep and rows to drop.
Cell = tuple[tuple[int, ...], int, int]


def _covers(rule: list[tuple[int, bool, int]], bins: tuple[int, ...]) -> bool:
    return all(bins[f] > b if above else bins[f] <= b for f, above, b in rule)


def _sums(cells: list[Cell]) -> tuple[int, int]:
    return sum(c[1] for c in cells), sum(c[2] for c in cells)


def _grow(cells: list[Cell], width: int, most: int) -> list[tuple[int, bool, int]]:
    """Adds the condition with the most information gain while rows to keep are still covered."""
    rule: list[tuple[int, bool, int]] = []
    while len(rule) < most:
        keep, drop = _sums(cells)
        if not keep or not drop:
            break
        now = math.log2(drop / (keep + drop))
        best = (1e-9, None)
        for f in range(width):
            by_bin: dict[int, list[int]] = {}
            for bins, k, d in cells:
                x = by_bin.setdefault(bins[f], [0, 0])
                x[0] += k
                x[1] += d
            k_low = d_low = 0
            for b in sorted(by_bin)[:-1]:
                k_low += by_bin[b][0]
                d_low += by_bin[b][1]
                for above, k, d in ((False, k_low, d_low), (True, keep - k_low, drop - d_low)):
                    if d:
                        gain = d * (math.log2(d / (k + d)) - now)
                        if gain > best[0]:
                            best = (gain, (f, above, b))
        if best[1] is None:
            break
        rule.append(best[1])
        cells = [c for c in cells if _covers(rule, c[0])]
    return rule


def _tightest(rule: list[tuple[int, bool, int]]) -> list[tuple[int, bool, int]]:
    """Of conditions on the same side of a feature, the one that implies the others."""
    best: dict[tuple[int, bool], int] = {}
    for f, above, b in rule:
        best[f, above] = b if (f, above) not in best else (max if above else min)(best[f, above], b)
    return [(f, above, b) for (f, above), b in best.items()]


def _worth(rule, cells: list[Cell]) -> float:
    keep, drop = _sums([c for c in cells if _covers(rule, c[0])])
    return (drop - keep) / max(drop + keep, 1)


def cover(grow: list[Cell], prune: list[Cell], width: int, precision: float, most_rules: int = 12, most_conditions: int = 4) -> list[list[tuple[int, bool, int]]]:
    """Sequential covering; a rule is kept if enough of what it covers, also on rows apart, is to be dropped."""
    rules = []
    while len(rules) < most_rules and all(_sums(grow)):
        rule = _grow(grow, width, most_conditions)
        if not rule:
            break
        # The shortest beginning of the rule that is worth most on the rows apart.
        rule = max((rule[:i] for i in range(1, len(rule) + 1)), key=lambda r: (_worth(r, prune), -len(r)))
        rule = _tightest(rule)
        for cells in (prune, grow):
            keep, drop = _sums([c for c in cells if _covers(rule, c[0])])
            if drop < 2 or drop < precision * (keep + drop):
                return rules
        rules.append(rule)
        grow, prune = ([c for c in cells if not _covers(rule, c[0])] for cells in (grow, prune))
    return rules


def learn(docs: DataFrame, labels: DataFrame, bound: int = SAMPLE_ROWS, precision: float = 0.9, label: str = "quality") -> DecisionList:
    """The list for rows of (doc_id, text) that fail `label` (0)."""
    names = list(features())
    sample = statistics(labelled_sample(docs, labels, label, bound, 9)).select("label", *(c.alias(n) for n, c in features().items()))
    sample = settle(sample, "statistics")
    cuts = sample.approxQuantile(names, [i / BINS for i in range(1, BINS)], 0.005)
    cuts = [sorted(set(c)) for c in cuts]
    bins = [sum(((F.col(n) > t).cast("int") for t in c), F.lit(0)).alias(n) for n, c in zip(names, cuts, strict=True)]
    apart = (F.pmod(F.xxhash64(*names, F.lit(3)), F.lit(3)) == 0).alias("apart")
    counted = sample.select("label", apart, *bins).groupBy("apart", *names).agg(F.sum((F.col("label") == 1).cast("long")).alias("keep"), F.sum((F.col("label") == 0).cast("long")).alias("drop"))
    cells: dict[bool, list[Cell]] = {False: [], True: []}
    for r in sorted(counted.collect()):  # at most a cell for each row of the sample
        cells[r["apart"]].append((tuple(r[n] for n in names), r["keep"], r["drop"]))
    rules = cover(cells[False], cells[True], len(names), precision)
    return DecisionList([tuple(Condition(names[f], above, cuts[f][b]) for f, above, b in rule) for rule in rules])


def judge(docs: DataFrame, rules: DecisionList, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, statistics, base_failed, kept) of whole texts."""
    counted = statistics(docs.select(id_col, text_col), text_col).withColumn("base_failed", base_failed())
    return counted.withColumn("kept", ~F.col("base_failed") & rules.keeps())
