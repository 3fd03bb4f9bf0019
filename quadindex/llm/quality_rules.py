"""Quality rules with risk-controlled thresholds, by DataFrame and SQL functions only.

Every rule is a measure between 0 and 1 that is higher for worse texts. Its cutoff in a stratum is the strictest of a
fixed grid for which an exact binomial test on the labelled good texts of that stratum shows that the rule rejects at most
``alpha / rules`` of them: with n good texts, at most k may lie above the cutoff, where k is the largest count with
P(Binomial(n, alpha / rules) <= k) <= delta / (rules * strata). Cutoffs are tested from the loosest on and the first
failure ends the sequence, which needs no further correction; rules and strata are corrected for by Bonferroni. So
with probability 1 - delta, all strata at once, no more than alpha of a stratum's good texts are rejected. Where there
are too few labels for the guarantee, the rule is off.

Defined cases: a null text has no words; a null lang is a stratum of its own; null and repeated ids keep their rows (a
null id has no label, a document labelled good twice counts twice); no labels: all rules are off; an empty table gives
an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quadindex.llm.common import text_or_empty, written

GRID = 100
RULES = {
    "symbols": "n_symbols / greatest(word_chars, 1)",
    "repeats": "n_repeat_words / greatest(n_words, 1)",
    "lines": "n_dup_lines / greatest(n_lines, 1)",
    "capitals": "n_capitals / greatest(word_chars, 1)",
    "long_words": "word_chars / greatest(n_words, 1) / 40",
    "short_words": "n_words / greatest(word_chars, 1)",
}


def repeat_words(words: str = "w") -> Column:
    """Words in 3-word windows that occur twice or more. Sorting window hashes with positions in their low bits puts
    equal windows side by side; the words decide where the hashes are equal."""
    bits = f"if(size({words}) < 16777216, 24, 31)"
    m = f"(shiftleft(1L, {bits}) - 1L)"

    def same(a: str, c: str) -> str:
        equal = " and ".join(f"{words}[int({a} & {m}) + {i}] = {words}[int({c} & {m}) + {i}]" for i in range(3))
        return f"(shiftright({a}, {bits}) = shiftright({c}, {bits}) and {equal})"

    before, after = same("k", "s[j - 1]"), same("k", "s[j + 1]")
    places = f"sort_array(transform(filter(transform(s, (k, j) -> if((j > 0 and {before}) or (j + 1 < size(s) and {after}), k & {m}, -1L)), x -> x >= 0), x -> x))"
    covered = f"aggregate({places}, named_struct('n', 0L, 'at', -3L), (a, p) -> named_struct('n', a.n + least(3L, p - a.at), 'at', p), a -> a.n)"
    return F.expr(f"if(size(s) = 0, 0L, {covered})")


def measured(docs: DataFrame) -> DataFrame:
    """(doc_id, stratum, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines, n_capitals)."""
    lang = docs["lang"].cast("string") if "lang" in docs.columns else F.lit(None).cast("string")
    rows = docs.select("doc_id", lang.alias("stratum"), text_or_empty(docs).alias("text"))
    rows = rows.withColumn("w", F.expr(r"filter(split(text, '[\\x20\\x09-\\x0D]+'), x -> x <> '')"))
    rows = rows.withColumn("lines", F.expr(r"filter(split(text, '\n'), x -> x rlike '[^\\x20\\x09-\\x0D]')"))
    rows = rows.withColumn("h", F.expr("if(size(w) < 3, array(), transform(sequence(0, size(w) - 3), i -> xxhash64(w[i], w[i + 1], w[i + 2])))"))
    bits = "if(size(w) < 16777216, 24, 31)"
    rows = rows.withColumn("s", F.expr(f"if(size(array_distinct(h)) = size(h), cast(array() as array<bigint>), sort_array(transform(h, (x, i) -> shiftleft(shiftright(x, {bits}), {bits}) | i)))"))
    return rows.select(
        "doc_id",
        "stratum",
        F.size("w").cast("long").alias("n_words"),
        F.length(F.array_join("w", "")).cast("long").alias("word_chars"),
        F.expr("length(text) - length(regexp_replace(text, '[#*$%&|<>]+', ''))").cast("long").alias("n_symbols"),
        F.expr("size(lines) - size(array_distinct(lines))").cast("long").alias("n_dup_lines"),
        repeat_words().alias("n_repeat_words"),
        F.size("lines").cast("long").alias("n_lines"),
        F.expr("length(text) - length(regexp_replace(text, '[A-Z]+', ''))").cast("long").alias("n_capitals"),
        F.expr("size(w) < 50").alias("short"),
    )


def allowed(n: str, alpha: float, delta: str) -> Column:
    """The largest k with P(Binomial(n, alpha) <= k) <= delta, or -1; terms are summed in their logarithms' order."""
    step = f"a.l + if(i = 0, 0D, ln(({n} - i + 1) / i) + ln({alpha}D / (1 - {alpha}D)))"
    return F.expr(f"""aggregate(sequence(0L, cast({n} * {alpha}D as bigint) + 1L), named_struct('l', {n} * ln(1 - {alpha}D), 'c', 0D, 'k', -1L),
        (a, i) -> named_struct('l', {step}, 'c', a.c + exp({step}), 'k', if(a.c + exp({step}) <= {delta}, i, a.k)), a -> a.k)""")


def cutoffs(rows: DataFrame, labels: DataFrame, alpha: float, delta: float) -> DataFrame:
    """(stratum, cutoff map<rule, double>): a text is rejected where a measure is above its rule's cutoff."""
    good = rows.where("not base_failed").join(labels.where("quality = 1").select("doc_id"), "doc_id")
    ruled = good.select("stratum", F.explode(F.map_from_arrays(F.array(*map(F.lit, RULES)), F.array(*[F.expr(f"cast(least(ceil(({x}) * {GRID}), {GRID}) as int)") for x in RULES.values()]))).alias("rule", "cell"))
    cells = ruled.groupBy("stratum", "rule", "cell").agg(F.count(F.lit(1)).alias("n"))
    strata = good.groupBy("stratum").agg(F.count(F.lit(1)).alias("good"))
    strata = strata.crossJoin(strata.agg(F.count(F.lit(1)).alias("strata")))  # one row on the right
    strata = strata.withColumn("allowed", allowed("good", alpha / len(RULES), f"({delta}D / ({len(RULES)} * strata))"))
    above = Window.partitionBy("stratum", "rule").orderBy(F.desc("cell")).rowsBetween(Window.unboundedPreceding, 0)
    # the texts above cell c's upper end c / GRID lie in the cells after c, so the strictest cutoff is the highest cell that can't go
    cells = cells.withColumn("gone", F.sum("n").over(above)).join(strata.withColumnRenamed("stratum", "of"), F.col("stratum").eqNullSafe(F.col("of")))
    first = cells.where("allowed >= 0").groupBy("stratum", "rule").agg(F.max(F.when(F.col("gone") > F.col("allowed"), F.col("cell"))).alias("cell"))
    return first.groupBy("stratum").agg(F.map_from_entries(F.collect_list(F.struct("rule", (F.coalesce("cell", F.lit(0)) / GRID).alias("cutoff")))).alias("cutoff"))


def judged(docs: DataFrame, labels: DataFrame, alpha: float = 0.05, delta: float = 0.05) -> DataFrame:
    """(doc_id, the measures, base_failed, failed_rules array<string>, kept)."""
    rows = measured(docs)
    rows = written(rows.withColumn("base_failed", F.expr("n_words < 50 or 100 * n_repeat_words > 50 * n_words")), "measured")
    found = cutoffs(rows, labels, alpha, delta).withColumnRenamed("stratum", "of")
    failed = F.array(*[F.expr(f"case when ceil(({x}) * {GRID}) / {GRID} > cutoff['{r}'] then '{r}' end") for r, x in RULES.items()])
    out = rows.join(found, F.col("stratum").eqNullSafe(F.col("of")), "left").withColumn("failed_rules", F.filter(failed, lambda x: x.isNotNull()))
    return out.withColumn("kept", ~F.col("base_failed") & (F.size("failed_rules") == 0))
