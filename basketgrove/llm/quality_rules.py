"""Quality rules as a short-circuit cascade of SQL expressions.

Measures of the words, symbols, lines and repeats of a text are columns. The
rules beyond the base check form one CASE, so that a text rejected by one rule
is not tested by the next. Their order follows a bounded sample of rows from
everywhere in the table: at each place of the cascade goes the rule with the
most rejections per second among the texts that the rules before it let pass.
Times below what the clock resolves count as that much, so that noise does not
order cheap rules. The order changes the work, never the verdict.

All of it is native: no Python runs on executors. Texts stay whole and rows
stay in place, so nothing is shuffled. Repeated five-word windows are found by
sorting 64-bit window hashes within the row, and only in texts whose windows
aren't all distinct.

Defined cases: a null, empty or wordless text has all measures 0, fails the
base check and is dropped; texts of any length are read whole; repeated rows
are judged each; an empty table gives no rows; other columns pass through,
and those named as a measure are replaced.
"""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# The characters of the word and symbol rules.
BLANKS = " \t\n\x0b\f\r"
SYMBOLS = "[#*$%&|<>]"
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines")
SAMPLE_ROWS = 1000
#: Longer texts are left out of the sample only. The sample is read so many times over to be timed.
SAMPLE_BYTES, REPEATS = 1 << 17, 10


def _let(value: Column, body) -> Column:
    """``body`` of a value that is computed once."""
    return F.transform(F.array(value), body)[0]


def _covered(windows: Column, size: int) -> Column:
    """Words inside windows whose hash occurs twice or more."""

    def of_sorted(s: Column) -> Column:
        same = lambda x, j, step: F.coalesce(F.get(s, j + F.lit(step))["h"] == x["h"], F.lit(False))
        at = F.sort_array(F.transform(F.filter(s, lambda x, j: same(x, j, -1) | same(x, j, 1)), lambda x: x["i"]))
        return _let(at, lambda d: F.aggregate(F.transform(d, lambda p, j: F.least(F.lit(size), F.coalesce(F.get(d, j + F.lit(1)), p + F.lit(size)) - p)), F.lit(0), lambda a, x: a + x))

    ordered = lambda w: F.sort_array(F.transform(w, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
    return _let(windows, lambda w: F.when(F.size(F.array_distinct(w)) == F.size(w), F.lit(0)).otherwise(_let(ordered(w), of_sorted)))


def measures(docs: DataFrame, text: str = "text", size: int = 5) -> DataFrame:
    """Adds the measures and the words themselves as ``quality_words``."""
    whole = F.coalesce(F.col(text), F.lit(""))
    bare = F.btrim(whole, F.lit(BLANKS))
    words = F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, r"[ \t-\r]+"))
    lines = F.filter(F.split(whole, "\n"), lambda x: F.btrim(x, F.lit(BLANKS)) != "")
    out = docs.drop(*MEASURES).withColumn("quality_words", words).withColumn("quality_lines", lines)
    hashes = F.transform("quality_words", lambda w: F.xxhash64(w))
    windows = _let(hashes, lambda h: F.transform(F.sequence(F.lit(0), F.size(h) - size), lambda i: F.xxhash64(*(F.get(h, i + F.lit(k)) for k in range(size)))))
    repeat = F.when(F.size("quality_words") <= size, F.lit(0)).otherwise(_covered(windows, size))
    return out.withColumns({
        "n_words": F.size("quality_words").cast("long"),
        "word_chars": F.length(F.array_join("quality_words", "")).cast("long"),
        "n_symbols": F.regexp_count(whole, F.lit(SYMBOLS)).cast("long"),
        "n_lines": F.size("quality_lines").cast("long"),
        "n_dup_lines": (F.size("quality_lines") - F.size(F.array_distinct("quality_lines"))).cast("long"),
        "n_repeat_words": repeat.cast("long"),
    }).drop("quality_lines")


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def _count(test) -> Column:
    return F.size(F.filter("quality_words", test))


#: Each is true where a text is rejected.
RULES = {
    "symbols": lambda: 100 * F.col("n_symbols") > 10 * F.col("word_chars"),
    "repeated_lines": lambda: 100 * F.col("n_dup_lines") > 30 * F.col("n_lines"),
    "word_length": lambda: (F.col("word_chars") < 2 * F.col("n_words")) | (F.col("word_chars") > 20 * F.col("n_words")),
    "capitals": lambda: 100 * _count(lambda w: (w == F.upper(w)) & (w != F.lower(w))) > 60 * F.col("n_words"),
    "no_letters": lambda: 100 * _count(lambda w: (F.upper(w) != w) | (F.lower(w) != w)) < 50 * F.col("n_words"),
    "separators": lambda: 100 * _count(lambda w: ~F.rlike(w, F.lit(r"[\p{L}\p{N}]"))) > 30 * F.col("n_words"),
}


def greedy_order(rejected: list[list[bool]], costs: list[float]) -> list[tuple[int, float]]:
    """Rules by number with the share each rejects of what reaches it: the most rejections per cost first."""
    left, order = rejected, []
    todo = list(range(len(costs)))
    while todo:
        counts = {k: sum(row[k] for row in left) for k in todo}
        best = min(todo, key=lambda k: (-counts[k] / costs[k], costs[k], k))
        order.append((best, counts[best] / max(len(left), 1)))
        left = [row for row in left if not row[best]]
        todo.remove(best)
    return order


def order_rules(docs: DataFrame, text: str = "text", rows: int = SAMPLE_ROWS) -> list[tuple[str, float, float]]:
    """(rule, share rejected of what reaches it, seconds) on at most ``rows`` rows, chosen by a hash of their place."""
    span = 1 << 30
    limit = min(span, span * (3 * rows // 2 + 200) // max(docs.count(), 1))  # half as many again, so that few rows are ranked
    placed = docs.select(text, F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(span)).alias("place"))
    taken = placed.filter((F.col("place") < limit) & (F.octet_length(text) <= SAMPLE_BYTES)).orderBy("place").limit(rows).select(text).collect()
    held = docs.sparkSession.createDataFrame([(r[0],) for r in taken], f"`{text}` string")
    sample = measures(held, text).filter(~base_failed()).persist()
    rejected = [[bool(x) for x in r] for r in sample.select(*(F.coalesce(rule(), F.lit(False)).alias(name) for name, rule in RULES.items())).collect()]
    again = sample.withColumn("again", F.explode(F.sequence(F.lit(1), F.lit(REPEATS))))

    def seconds(*columns: Column) -> list[float]:
        out = []
        for _ in range(2):
            start = time.perf_counter()
            again.agg(*(F.sum(c.cast("int")) for c in columns), F.count("*")).first()
            out.append(time.perf_counter() - start)
        return sorted(out)

    base = seconds()
    unresolved = max(base[1] - base[0], 1e-3)
    costs = [max(seconds(rule())[0] - base[0], unresolved) for rule in RULES.values()]
    sample.unpersist()
    names = list(RULES)
    return [(names[k], share, costs[k]) for k, share in greedy_order(rejected, costs)]


def cascade(docs: DataFrame, text: str = "text", order: list[str] | None = None) -> DataFrame:
    """Adds the measures, base_failed, kept, and the rule that rejected the text (``base`` for the base check)."""
    order = order or [name for name, _, _ in order_rules(docs, text)]
    verdict = F.when(base_failed(), F.lit("base"))
    for name in order:
        verdict = verdict.when(RULES[name](), F.lit(name))
    out = measures(docs.drop("base_failed", "kept", "rejected_by"), text).withColumn("base_failed", base_failed()).withColumn("rejected_by", verdict)
    return out.withColumn("kept", F.col("rejected_by").isNull()).drop("quality_words")
