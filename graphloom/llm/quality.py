"""Quality rules as a learned decision list, in DataFrame functions only.

Statistics of every whole text are array and regex expressions inside the scan. A list of rules is learned by
sequential covering: a rule starts empty and gains the threshold condition of the best information gain until
it covers no good document of the growing part, is then pruned from its end on the other part, and is kept if
it is precise enough there; what it covers is taken away, and the next rule is grown. Learning reads a bounded
sample of labelled rows (`fit_rows`, the least hashes of their ids): some numbers for each, no texts. The rules
become one ordered CASE expression, so that applying them is a projection.

Null or empty text: no words, every statistic 0 and base_failed. Without labels of both kinds the list is empty
and keeps what the base keeps. Repeated rows are judged alike; repeated labels of an id count once (the worst).
Extra columns are left out.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, WORD, cut

#: Fixed pattern: the characters that count as symbols.
SYMBOLS = r"[#*$%&|<>]"


# ---- statistics ---------------------------------------------------------------------------------


def statistics(docs: DataFrame, key: str = "doc_id", text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """key (or the columns `keep`), n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and more counts for each row."""
    keep = keep or [key]
    t = F.coalesce(F.col(text).cast("string"), F.lit(""))
    chars = lambda pattern: F.length(F.regexp_replace(t, pattern, ""))
    base = docs.select(
        *keep,
        F.regexp_extract_all(t, F.lit(WORD), F.lit(0)).alias("_words"),
        F.filter(F.split(t, "\n", -1), lambda x: x.rlike(WORD)).alias("_lines"),
        chars(SPACE).cast("long").alias("word_chars"),
        chars(r"[^#*$%&|<>]+").cast("long").alias("n_symbols"),
        chars(r"[^A-Z]+").cast("long").alias("n_upper"),
        chars(r"[^!?]+").cast("long").alias("n_marks"),
        chars(r"[^0-9]+").cast("long").alias("n_digits"),
    )
    words = F.col("_words")
    counted = base.select(
        *[F.col(c) for c in base.columns if c not in ("_words", "_lines")],
        F.size("_words").cast("long").alias("n_words"),
        F.size("_lines").cast("long").alias("n_lines"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        F.when(
            F.size(words) >= 3,
            F.transform(F.slice(words, F.lit(1), F.size(words) - 2), lambda w, i: F.xxhash64(w, F.get(words, i + 1), F.get(words, i + 2))),
        ).alias("_grams"),
    )
    # few texts have a window twice; only they sort their windows
    grams = F.col("_grams")
    twice = F.size(F.array_distinct(grams)) < F.size(grams)
    placed = counted.withColumn(
        "_sorted", F.when(twice, F.sort_array(F.transform(grams, lambda g, i: F.struct(g.alias("g"), i.alias("i"))))).otherwise(F.lit(None))
    ).drop("_grams")
    row = F.col("_sorted")
    found = placed.withColumn(
        "_at",
        F.sort_array(
            F.transform(
                F.filter(row, lambda x, j: x["g"].eqNullSafe(F.get(row, j - 1)["g"]) | x["g"].eqNullSafe(F.get(row, j + 1)["g"])),
                lambda x: x["i"],
            )
        ),
    ).drop("_sorted")
    at = F.col("_at")
    spans = F.transform(at, lambda x, j: F.least(F.lit(3), F.coalesce(F.get(at, j + 1) - x, F.lit(3))))
    n = F.aggregate(spans, F.lit(0), lambda a, x: a + x)
    return found.withColumn("n_repeat_words", F.coalesce(n, F.lit(0)).cast("long")).drop("_at")


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def features() -> dict[str, Column]:
    """What rules can test: shares that do not depend on the length of a text."""
    share = lambda a, b: F.col(a) / F.greatest(F.col(b), F.lit(1))
    return {
        "mean_word_chars": share("word_chars", "n_words"),
        "symbol_share": share("n_symbols", "word_chars"),
        "dup_line_share": share("n_dup_lines", "n_lines"),
        "repeat_share": share("n_repeat_words", "n_words"),
        "upper_share": share("n_upper", "word_chars"),
        "mark_share": share("n_marks", "word_chars"),
        "digit_share": share("n_digits", "word_chars"),
    }


# ---- the decision list --------------------------------------------------------------------------


@dataclass
class Test:
    feature: str
    above: bool
    threshold: float

    def holds(self, row: dict[str, float]) -> bool:
        return row[self.feature] > self.threshold if self.above else row[self.feature] <= self.threshold

    def column(self) -> Column:
        c = F.col(self.feature)
        return c > F.lit(self.threshold) if self.above else c <= F.lit(self.threshold)

    def __str__(self) -> str:
        return f"{self.feature} {'>' if self.above else '<='} {self.threshold:.6g}"


@dataclass
class Rule:
    tests: list[Test] = field(default_factory=list)
    bad: int = 0
    good: int = 0

    def holds(self, row: dict[str, float]) -> bool:
        return all(t.holds(row) for t in self.tests)

    def __str__(self) -> str:
        return " and ".join(map(str, self.tests)) + f"  (covers {self.bad} bad, {self.good} good)"


@dataclass
class DecisionList:
    """Rules in order; the first that holds gives the verdict, which is to reject; else a row is kept."""

    rules: list[Rule] = field(default_factory=list)

    def fired(self) -> Column:
        """The number of the first rule that holds, from 1; 0 if none does."""
        c = F.lit(0)
        for i in range(len(self.rules), 0, -1):
            both = F.lit(True)
            for t in self.rules[i - 1].tests:
                both = both & t.column()
            c = F.when(both, F.lit(i)).otherwise(c)
        return c


def _candidates(rows: list[dict], names: list[str], most: int) -> dict[str, list[float]]:
    """Midpoints between different values, thinned to even ranks."""
    out = {}
    for n in names:
        values = sorted({r[n] for r in rows})
        mids = [(a + b) / 2 for a, b in zip(values, values[1:])]
        if len(mids) > most:
            ranked = sorted(r[n] for r in rows)
            picks = {ranked[len(ranked) * k // most] for k in range(1, most)}
            mids = sorted({*(m for m in picks if m < values[-1]), *mids[: most // 8], *mids[-most // 8 :]})
        out[n] = mids
    return out


def _best_test(bad: list[dict], good: list[dict], cuts: dict[str, list[float]]) -> tuple[float, Test | None]:
    from bisect import bisect_left

    base = math.log2(len(bad) / (len(bad) + len(good)))
    best = (0.0, None)
    for name, mids in cuts.items():
        if not mids:
            continue
        # how many rows lie at or under each cut
        p, n = [0] * (len(mids) + 1), [0] * (len(mids) + 1)
        for r in bad:
            p[bisect_left(mids, r[name])] += 1
        for r in good:
            n[bisect_left(mids, r[name])] += 1
        under_p = under_n = 0
        for k, m in enumerate(mids):
            under_p, under_n = under_p + p[k], under_n + n[k]
            for above, a, b in ((False, under_p, under_n), (True, len(bad) - under_p, len(good) - under_n)):
                if a:
                    gain = a * (math.log2(a / (a + b)) - base)
                    if gain > best[0] + 1e-9:
                        best = (gain, Test(name, above, m))
    return best


def learn(rows: list[dict], names: list[str], precision: float = 0.95, least: int = 3, most_rules: int = 12, most_tests: int = 4, cuts: int = 64) -> DecisionList:
    """Sequential covering of the rows with row["bad"]; row["prune"] marks the part that rules are pruned on."""
    left, found = list(rows), DecisionList()
    while len(found.rules) < most_rules:
        grow = [r for r in left if not r["prune"]]
        bad, good = [r for r in grow if r["bad"]], [r for r in grow if not r["bad"]]
        if len(bad) < least or not any(not r["bad"] for r in rows):
            break
        options, rule = _candidates(grow, names, cuts), Rule()
        while good and len(rule.tests) < most_tests:
            gain, test = _best_test(bad, good, options)
            if test is None:
                break
            rule.tests.append(test)
            bad, good = [r for r in bad if test.holds(r)], [r for r in good if test.holds(r)]
        if not rule.tests:
            break
        prune = [r for r in left if r["prune"]]

        def worth(tests: list[Test]) -> float:
            over = [r["bad"] for r in prune if all(t.holds(r) for t in tests)]
            return (2 * sum(over) - len(over)) / len(over) if over else -1.0

        tests = rule.tests
        while len(tests) > 1 and worth(tests[:-1]) >= worth(tests):
            tests = tests[:-1]
        rule = Rule(tests)
        over = [r["bad"] for r in left if rule.holds(r)]
        rule.bad, rule.good = sum(over), len(over) - sum(over)
        if rule.bad < least or rule.bad < precision * len(over):
            break
        found.rules.append(rule)
        left = [r for r in left if not rule.holds(r)]
    return found


def fit(stats: DataFrame, labels: DataFrame, key: str = "doc_id", label: str = "quality", fit_rows: int = 20_000) -> DecisionList:
    """A decision list against label 0, from at most fit_rows labelled rows that the base does not fail."""
    named = features()
    votes = labels.where(F.col(label).isNotNull()).groupBy(F.col(key).alias("_key")).agg(F.min(label).alias("_label"))
    known = stats.where(~base_failed()).join(votes, F.col(key) == F.col("_key"))
    known = cut(known.select(F.xxhash64(key).alias("h"), (F.col("_label") == 0).alias("bad"), *[c.alias(n) for n, c in named.items()]), "known")
    # the least hashes, of which tasks send little more than the share that is wanted
    share = min(1.0, 1.3 * fit_rows / max(known.count(), 1))
    few = known if share == 1.0 else known.where(F.col("h") < F.lit(int(share * (1 << 64)) - (1 << 63)))
    sample = few.orderBy("h", "bad", *named).limit(fit_rows).collect()
    rows = [r.asDict() | {"prune": (r["h"] >> 7) % 3 == 0} for r in sample]
    return learn(rows, list(named))


def judge(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """key, the statistics, base_failed, rule (0: none) and kept for each row of docs."""
    stats = cut(statistics(docs, key, text), "statistics")
    rules = fit(stats, labels, key, **options)
    judged = stats.select("*", *[c.alias(n) for n, c in features().items()])
    return judged.select(
        key,
        "n_words",
        "word_chars",
        "n_symbols",
        "n_dup_lines",
        "n_repeat_words",
        base_failed().alias("base_failed"),
        F.when(base_failed(), F.lit(False)).otherwise(rules.fired() == 0).alias("kept"),
        rules.fired().alias("rule"),
    )


def keep_good(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """docs without the rows that are rejected; its columns stay as they are, whatever their names.

    Rows are written once with their statistics: labelled ones teach the rules, and the rules are applied to all. No text
    is shuffled, and none is read twice.
    """
    rows = docs.select(F.struct(*docs.columns).alias("_row"), F.col(key), F.col(text))
    stats = cut(statistics(rows, key, text, keep=["_row", key]), "statistics")
    rules = fit(stats.drop("_row"), labels, key, **options)
    judged = stats.select("*", *[c.alias(n) for n, c in features().items()])
    return judged.where(~base_failed() & (rules.fired() == 0)).select("_row.*")
