"""Quality rules: a decision list learned from labelled statistics.

Statistics of a text are DataFrame expressions over its own words and lines; no
row leaves its partition. Sequential covering grows conjunctions of thresholds
for the low-quality class by information gain, prunes them on held-back rows and
emits the ordered list as one conditional expression.

The list is fitted on a bounded sample of labelled rows: at most
``Fit.sample_rows``, those of the smallest hash of their id. Statistics and
verdicts cover every row.

Defined cases: a null text is an empty one (all counts zero, base failed);
labels that disagree on a doc_id count as low quality; rows with repeated or null
doc_id are judged by their own text; without usable labels the list is empty and
the base rules alone decide; other columns pass through whatever their names.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

GAP = r"[\x20\x09-\x0D]+"
BASE = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
FEATURES = ["n_words", "mean_word", "symbol_share", "dup_line_share", "repeat_share", "distinct_share", "upper_share"]


@dataclass(frozen=True)
class Fit:
    """Bounds of the fit: labelled rows, thresholds tried per statistic, conditions per rule, rules."""

    sample_rows: int = 8192
    thresholds: int = 32
    conditions: int = 3
    rules: int = 12
    precision: float = 0.9


def _let(value: Column, body) -> Column:
    """``body`` applied to a value that is computed once."""
    return F.transform(F.array(value), body)[0]


def _covered(windows: Column) -> Column:
    """Words in windows that occur twice or more; windows are five words wide, one for each start."""

    def of_sorted(s: Column) -> Column:
        same = lambda i, j: F.get(s, i)["h"] == F.get(s, j)["h"]
        starts = F.sort_array(F.transform(F.filter(s, lambda x, i: F.coalesce(same(i, i - 1), F.lit(False)) | F.coalesce(same(i, i + 1), F.lit(False))), lambda x: x["at"]))
        spans = lambda p: F.aggregate(p, F.struct(F.lit(0).alias("n"), F.lit(-5).alias("last")), lambda acc, at: F.struct((acc["n"] + F.least(F.lit(5), at - acc["last"])).alias("n"), at.alias("last")), lambda acc: acc["n"])
        return _let(starts, spans)

    numbered = F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("at")))
    return _let(F.sort_array(numbered), of_sorted)


def with_statistics(frame: DataFrame, text: str) -> DataFrame:
    """Adds the base statistics and the features of the column ``text``, dropping nothing."""
    out = frame.withColumn("_t", F.coalesce(F.col(text).cast("string"), F.lit("")))
    out = out.withColumn("_w", F.array_remove(F.split("_t", GAP), ""))
    out = out.withColumn("_l", F.filter(F.split("_t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")))
    out = out.withColumn("_h", F.transform("_w", lambda w: F.xxhash64(w)))
    window = lambda i: F.xxhash64(*[F.get(F.col("_h"), i + j) for j in range(5)])
    out = out.withColumn("_g", F.when(F.size("_h") >= 5, F.transform(F.sequence(F.lit(0), F.size("_h") - 5), window)).otherwise(F.array().cast("array<bigint>")))
    out = out.withColumns({
        "n_words": F.size("_w").cast("long"),
        "word_chars": F.char_length(F.array_join("_w", "")).cast("long"),
        "n_symbols": F.regexp_count("_t", F.lit(r"[#*$%&|<>]")).cast("long"),
        "n_dup_lines": (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long"),
        "n_repeat_words": F.when(F.size(F.array_distinct("_g")) == F.size("_g"), F.lit(0)).otherwise(_covered(F.col("_g"))).cast("long"),
        "_upper": F.regexp_count("_t", F.lit(r"\p{Lu}")),
        "_kinds": F.size(F.array_distinct("_h")),
        "_lines": F.size("_l"),
    })
    words = F.greatest(F.col("n_words"), F.lit(1))
    out = out.withColumns({
        "mean_word": F.col("word_chars") / words,
        "symbol_share": F.col("n_symbols") / words,
        "dup_line_share": F.col("n_dup_lines") / F.greatest(F.col("_lines"), F.lit(1)),
        "repeat_share": F.col("n_repeat_words") / words,
        "distinct_share": F.col("_kinds") / words,
        "upper_share": F.col("_upper") / F.greatest(F.col("word_chars"), F.lit(1)),
        "base_failed": (F.col("n_words") < 10) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 20),
    })
    return out.drop("_t", "_w", "_l", "_h", "_g", "_upper", "_kinds", "_lines")


Condition = tuple[str, str, float]
Rule = tuple[Condition, ...]


def _holds(rule: Rule, row: dict) -> bool:
    return all(row[f] >= x if op == ">=" else row[f] <= x for f, op, x in rule)


def _counts(rule: Rule, rows: list[dict]) -> tuple[int, int]:
    hits = [r["bad"] for r in rows if _holds(rule, r)]
    return sum(hits), len(hits) - sum(hits)


def _candidates(rows: list[dict], fit: Fit) -> list[Condition]:
    found = []
    for f in FEATURES:
        values = sorted({r[f] for r in rows})
        cuts = values if len(values) <= fit.thresholds else [values[i * (len(values) - 1) // (fit.thresholds - 1)] for i in range(fit.thresholds)]
        found += [(f, op, x) for x in dict.fromkeys(cuts) for op in (">=", "<=")]
    return found


def _grow(rows: list[dict], fit: Fit) -> Rule:
    rule: Rule = ()
    inside = rows
    while len(rule) < fit.conditions:
        bad, good = _counts((), inside)
        if not good or not bad:
            break
        before, best = math.log2(bad / (bad + good)), (0.0, None)
        for condition in _candidates([r for r in inside if r["bad"]], fit):
            p, n = _counts((condition,), inside)
            if p:
                best = max(best, (p * (math.log2(p / (p + n)) - before), condition), key=lambda x: x[0])
        if best[1] is None:
            break
        rule += (best[1],)
        inside = [r for r in inside if _holds((best[1],), r)]
    return rule


def _pruned(rule: Rule, rows: list[dict]) -> Rule:
    def worth(r: Rule) -> float:
        p, n = _counts(r, rows)
        return (p - n) / (p + n) if p + n else -1.0

    return max((rule[:k] for k in range(1, len(rule) + 1)), key=lambda r: (worth(r), -len(r)), default=())


def learn(rows: list[dict], fit: Fit = Fit()) -> list[Rule]:
    """Ordered rules that each reject what they cover; rows hold FEATURES and ``bad``."""
    grow, prune = [r for i, r in enumerate(rows) if i % 3], [r for i, r in enumerate(rows) if not i % 3]
    found: list[Rule] = []
    while len(found) < fit.rules and any(r["bad"] for r in grow):
        rule = _pruned(_grow(grow, fit), prune)
        p, n = _counts(rule, prune) if rule else (0, 0)
        p2, n2 = _counts(rule, grow) if rule else (0, 0)
        if not rule or p < 2 or p < fit.precision * (p + n) or p2 < fit.precision * (p2 + n2):
            break
        found.append(rule)
        grow, prune = [r for r in grow if not _holds(rule, r)], [r for r in prune if not _holds(rule, r)]
    return found


def learn_from_labels(docs: DataFrame, labels: DataFrame, fit: Fit = Fit()) -> list[Rule]:
    """Fit on the bounded sample of labelled documents."""
    known = labels.where("doc_id is not null and quality is not null").groupBy(F.col("doc_id").alias("_id")).agg((F.min("quality") < 1).alias("bad"))
    sample = known.orderBy(F.xxhash64("_id"), "_id").limit(fit.sample_rows)
    # bounded by sample_rows
    joined = docs.select(F.col("doc_id").alias("_id"), F.col("text").alias("_text")).join(F.broadcast(sample), "_id")
    told = with_statistics(joined, "_text").select("_id", F.struct("bad", "base_failed", *FEATURES).alias("r"))
    # an id on many rows is one row here: that of the largest statistics
    picked = told.groupBy("_id").agg(F.max("r").alias("r")).select("_id", "r.*")
    rows = {r["_id"]: r.asDict() for r in sorted(picked.collect()) if not r["base_failed"]}
    return learn(list(rows.values()), fit)


def decision(rules: list[Rule]) -> Column:
    """The list as one conditional expression: the number of the first rule that holds, from 1, else null."""
    out: Column | None = None
    for number, rule in enumerate(rules, 1):
        test = F.lit(True)
        for f, op, x in rule:
            test = test & (F.col(f) >= x if op == ">=" else F.col(f) <= x)
        out = F.when(test, number) if out is None else out.when(test, number)
    return F.lit(None).cast("int") if out is None else out.cast("int")


def judge(docs: DataFrame, rules: list[Rule]) -> DataFrame:
    """Statistics, verdict and the rule behind it for each row, beside its whole row in ``_row``."""
    boxed = docs.select(F.struct("*").alias("_row"), F.col("text").alias("_text"))
    told = with_statistics(boxed, "_text").withColumn("rule", F.when(F.col("base_failed"), F.lit(0)).otherwise(decision(rules)))
    return told.withColumn("kept", F.col("rule").isNull())


def keep_good(docs: DataFrame, rules: list[Rule]) -> DataFrame:
    """The rows that no rule rejects, with their own columns."""
    # not a filter: that would be pushed below the statistics and repeat their expressions
    return judge(docs, rules).select(F.explode(F.when(F.col("kept"), F.array("_row"))).alias("_row")).select("_row.*")
