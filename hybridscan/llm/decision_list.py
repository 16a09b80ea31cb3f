"""Quality rules as a learned decision list, in DataFrame operations only.

Text statistics are built-in expressions over whole texts.  Labelled rows are summed up by binned
statistics, a table bounded by the bins (at most ``BINS`` to the power of the features, rows
nonetheless), and sequential covering runs over those sums on the driver: a conjunction of
thresholds is grown by information gain, pruned on rows set aside, kept if it is precise on both,
and what it covers is removed.  The list comes out as one ordered conditional expression.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import log2

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, WORD, fold, materialise

SHARES = (0.02, 0.1, 0.3, 0.5, 0.7, 0.9, 0.98)
BINS = len(SHARES) + 2
PRECISE = 0.9
NEARLY = 0.95
LEAST = 5
LONGEST = 4
RULES = 24
MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_upper", "n_lines"]


def let(value: Column, body) -> Column:
    """body(value) with value evaluated once."""
    return F.transform(F.array(value), body)[0]


def repeated_words(words: Column) -> Column:
    """Words inside three-word windows that occur twice or more in the array."""

    def among(hashes: Column) -> Column:
        pairs = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def placed(s: Column) -> Column:
            last = F.size(s) - 1
            twice = F.filter(F.sequence(F.lit(0), last), lambda j: F.coalesce(F.get(s, j)["h"] == F.get(s, j - 1)["h"], F.lit(False)) | F.coalesce(F.get(s, j)["h"] == F.get(s, j + 1)["h"], F.lit(False)))
            return F.sort_array(F.transform(twice, lambda j: F.get(s, j)["i"]))

        def covered(p: Column) -> Column:
            return F.aggregate(F.sequence(F.lit(1), F.size(p) - 1), F.lit(3), lambda n, k: n + F.least(F.lit(3), F.get(p, k) - F.get(p, k - 1)))

        return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), F.lit(0)).otherwise(let(pairs, lambda s: let(placed(s), covered)))

    windows = F.transform(F.sequence(F.lit(0), F.size(words) - 3), lambda i: F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2)))
    return F.when(F.size(words) < 4, F.lit(0)).otherwise(let(windows, among))


def statistics(docs: DataFrame) -> DataFrame:
    """All columns of docs as ``row`` and the measures of the text (null: none) as longs."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))

    def of_words(words: Column) -> Column:
        return F.struct(F.size(words).alias("n_words"), F.length(F.array_join(words, "")).alias("word_chars"), repeated_words(words).alias("n_repeat_words"))

    def of_lines(lines: Column) -> Column:
        return F.struct(F.size(lines).alias("n_lines"), (F.size(lines) - F.size(F.array_distinct(lines))).alias("n_dup_lines"))

    only = lambda keep: F.length(F.regexp_replace(text, f"[^{keep}]+", ""))
    measured = docs.select(
        F.struct("*").alias("row"), let(F.array_remove(F.split(text, SPACE), ""), of_words).alias("w"),
        let(F.filter(F.split(text, "\n"), lambda line: line.rlike(WORD)), of_lines).alias("l"), only("#*$%&|<>").alias("n_symbols"), only("A-Z").alias("n_upper"),
    )
    return measured.select("row", *[F.col(c).cast("long").alias(c.split(".")[-1]) for c in ("w.n_words", "w.word_chars", "n_symbols", "l.n_dup_lines", "w.n_repeat_words", "n_upper", "l.n_lines")])


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def ratios() -> dict[str, Column]:
    words, chars = F.greatest(F.col("n_words"), F.lit(1)), F.greatest(F.col("word_chars"), F.lit(1))
    return {
        "words": F.col("n_words").cast("double"), "word_length": F.col("word_chars") / words, "symbols": F.col("n_symbols") / words,
        "repeats": F.col("n_repeat_words") / words, "upper": F.col("n_upper") / chars, "dup_lines": F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1)),
    }


@dataclass(frozen=True)
class Test:
    feature: str
    above: bool
    threshold: float

    def column(self) -> Column:
        value = ratios()[self.feature]
        return value > self.threshold if self.above else value <= self.threshold

    def __str__(self):
        return f"{self.feature} {'>' if self.above else '<='} {self.threshold:.6g}"


@dataclass
class DecisionList:
    """Ordered conjunctions that reject; what none covers is kept."""

    rules: list[list[Test]]

    def kept(self) -> Column:
        found = None
        for rule in self.rules:
            hit = rule[0].column()
            for test in rule[1:]:
                hit = hit & test.column()
            found = (F if found is None else found).when(hit, F.lit(False))
        return F.lit(True) if found is None else found.otherwise(F.lit(True))

    def __str__(self):
        return "\n".join([f"if {' and '.join(map(str, r))}: reject" for r in self.rules] + ["else: keep"])


def cover(cells: list[tuple[list[int], list[int]]], thresholds: dict[str, list[float]]) -> DecisionList:
    """cells: (bin of each feature, [bad, good] to grow on and [bad, good] to prune on).  Bin b: above the first b thresholds."""
    names = list(thresholds)
    tests = [(f, above, k) for f, name in enumerate(names) for k in range(len(thresholds[name])) for above in (True, False)]
    holds = lambda bins, test: (bins[test[0]] > test[2]) == test[1]
    total = lambda rows, at: sum(n[at] for _, n in rows)
    rules: list[list[Test]] = []
    while len(rules) < RULES and total(cells, 0) >= LEAST:
        rule, inside = [], cells
        while len(rule) < LONGEST and total(inside, 1):
            bad, good = total(inside, 0), total(inside, 1)
            gains = {}
            for test in tests:
                p = n = 0
                for bins, counts in inside:
                    if holds(bins, test):
                        p, n = p + counts[0], n + counts[1]
                if p:
                    gains[test] = p * (log2(p / (p + n)) - log2(bad / (bad + good)))
            best = max(gains, key=gains.get, default=None)
            if best is None or gains[best] <= 1e-9:
                break
            # Of thresholds nearly as good, the one that leaves most texts alone.
            alike = [t for t in gains if t[:2] == best[:2] and gains[t] >= NEARLY * gains[best]]
            best = max(alike, key=lambda t: t[2] if t[1] else -t[2])
            rule.append(best)
            inside = [c for c in inside if holds(c[0], best)]
        if not rule:
            break

        def worth(part):
            p = n = 0
            for bins, counts in cells:
                if all(holds(bins, t) for t in part):
                    p, n = p + counts[2], n + counts[3]
            return (p - n) / (p + n) if p + n else -1.0

        rule = max((rule[:k] for k in range(len(rule), 0, -1)), key=worth)
        rows = [c for c in cells if all(holds(c[0], t) for t in rule)]
        for at in (0, 2):
            if total(rows, at) < PRECISE * (total(rows, at) + total(rows, at + 1)):
                rule = []
        if not rule or total(rows, 0) < LEAST:
            break
        rules.append([Test(names[f], above, thresholds[names[f]][k]) for f, above, k in rule])
        cells = [c for c in cells if not all(holds(c[0], t) for t in rule)]
    return DecisionList(rules)


def learn(measured: DataFrame, labels: DataFrame, doc_id: str = "doc_id") -> DecisionList:
    """measured: measures beside the id.  Rows that fail the base rules teach nothing; rows without a label or an id neither."""
    marks = labels.filter("quality is not null").groupBy(F.col("doc_id").alias(doc_id)).agg((F.avg("quality") >= 0.5).alias("good"))
    taught = measured.filter(~base_failed()).join(marks, doc_id).select(doc_id, "good", *[c.alias(n) for n, c in ratios().items()])
    names = list(ratios())
    # Quantiles of the positive values, and halfway from zero to the least of them: most statistics are zero for most texts.
    found = taught.agg(*[F.percentile_approx(F.when(F.col(n) > 0, F.col(n)), list(SHARES), 10_000).alias(n) for n in names]).first()
    positive = {n: sorted({float(v) for v in found[n] or [] if v > 0}) for n in names}
    thresholds = {n: [v[0] / 2 if v else 0.0, *v] for n, v in positive.items()}
    binned = taught.select("good", (F.coalesce(fold(F.col(doc_id), 3) == 0, F.lit(False))).alias("aside"), *[sum([F.when(F.col(n) > t, 1).otherwise(0) for t in thresholds[n]], F.lit(0)).alias(n) for n in names])
    count = lambda good, aside: F.count_if((F.col("good") == good) & (F.col("aside") == aside))
    sums = binned.groupBy(*names).agg(count(False, False).alias("a"), count(True, False).alias("b"), count(False, True).alias("c"), count(True, True).alias("d")).collect()
    return cover([([r[n] for n in names], [r["a"], r["b"], r["c"], r["d"]]) for r in sorted(sums)], thresholds)


def verdicts(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, the measures, base_failed and kept for every row; null or empty texts have no words and fail the base rules."""
    measured = materialise(statistics(docs.select("doc_id", "text")).select(F.col("row.doc_id").alias("doc_id"), *MEASURES))
    rules = learn(measured, labels)
    return measured.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base_failed().alias("base_failed"), (~base_failed() & rules.kept()).alias("kept"))


def accepted(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of docs that are kept, with their columns."""
    judged = materialise(statistics(docs))  # with the rows themselves: measured once, and no text is shuffled
    rules = learn(judged.select(F.col("row.doc_id").alias("doc_id"), *MEASURES), labels)
    return judged.filter(~base_failed() & rules.kept()).select("row.*")
