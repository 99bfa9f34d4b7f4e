"""Quality rules with thresholds that follow the data, by language and source.

Each text gets a few whole-number measures.  Measures of texts that pass the base rule go into quantile sketches: counts
of a measure's values rounded down to six significant bits, so that a quantile is at most a thirty-second too low.
Sketches merge by adding counts, whence they are a grouped aggregation with partial sums.  From the first, fifth and ninth
decile come fences by language and source, and a join applies them.  Deciles of a group are drawn to those of its language, and
those to the overall ones, as if ``PRIOR`` texts came from there, so that a small group has no fence of its own and a large one
no other.  Junk of up to a tenth of a group does not move its fences; a group of which more than a tenth has symbols,
repeated lines or repeated words is allowed more of them, and where fewer have them the fence is the slack.  Everything
runs as built-in expressions.

Null texts have no words; null language and source are groups of their own; texts fail the base rule with fewer than 20
words or with over 30 % of the words in repeated 8-word windows.  Texts of any length are taken whole.  Repeated rows count
repeatedly and get equal results, as do ties: a value at the fence passes.  Empty tables give empty results.  Columns other
than the four named are not looked at, so that their names may clash with any of ours.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BLANKS, settle, text_or_empty

#: Fixed value: the characters that count as symbols.
SYMBOLS = "#*$%&|<>"
WINDOW = 8
MIN_WORDS, MOST_REPEATED = 20, 30
#: Texts that the wider group counts for, and the fences: spreads from the median to the outer decile beyond that decile, and slack.
PRIOR, SPREADS = 400, 3
SLACK = {"m_symbols": 150, "m_word_length": 40, "m_dup_lines": 400, "m_repeats": 220}
DECILES = (1, 5, 9)


def bound_to(value: Column, body) -> Column:
    """``body(value)`` with ``value`` worked out once, though it occurs several times in the body."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words_of(text: Column) -> Column:
    return F.filter(F.split(F.translate(text, BLANKS, " " * len(BLANKS)), " ", -1), lambda w: w != "")


def repeated_words(words: Column, window: int = WINDOW) -> Column:
    """How many words lie in windows that occur twice or more among ``words``."""

    def covered(starts: Column) -> Column:
        reach = F.aggregate(starts, F.struct(F.lit(0).cast("long").alias("n"), F.lit(-window).cast("long").alias("at")), lambda a, s: F.struct((a["n"] + F.least(F.lit(window).cast("long"), s - a["at"])).alias("n"), s.alias("at")))
        return reach["n"]

    def twice(pairs: Column) -> Column:
        """Sorted starts of windows that have an equal neighbour in hash order."""
        n = F.size(pairs)
        same = lambda p, i, j: F.coalesce(F.get(pairs, j)["h"] == p["h"], F.lit(False))
        hits = F.filter(pairs, lambda p, i: ((i > 0) & same(p, i, i - 1)) | ((i < n - 1) & same(p, i, i + 1)))
        return bound_to(F.sort_array(F.transform(hits, lambda p: p["s"])), covered)

    def from_hashes(hashes: Column) -> Column:
        repeats = F.size(F.array_distinct(hashes)) < F.size(hashes)
        pairs = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.cast("long").alias("s"))))
        return F.when(repeats, bound_to(pairs, twice)).otherwise(F.lit(0).cast("long"))

    def from_words(w: Column) -> Column:
        ends = F.size(w) - window
        each = bound_to(F.transform(w, lambda x: F.xxhash64(x)), lambda h: F.transform(F.sequence(F.lit(0), ends), lambda i: F.xxhash64(*(F.get(h, i + k) for k in range(window)))))
        return F.when(ends > 0, bound_to(each, from_hashes)).otherwise(F.lit(0).cast("long"))

    return bound_to(words, from_words)


def measure(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """The base measures of every text, its group and its per-mille measures."""
    text = text_or_empty(text_col)
    lines = F.filter(F.split(text, "\n", -1), lambda x: F.trim(x, F.lit(BLANKS)) != "")
    found = docs.select(
        F.col(id_col).cast("long").alias(id_col),
        F.col(lang_col).cast("string").alias("lang"),
        F.col(source_col).cast("string").alias("source"),
        F.char_length(F.translate(text, BLANKS, "")).cast("long").alias("word_chars"),
        (F.char_length(text) - F.char_length(F.translate(text, SYMBOLS, ""))).cast("long").alias("n_symbols"),
        bound_to(lines, lambda x: F.struct(F.size(x).cast("long").alias("n"), F.size(F.array_distinct(x)).cast("long").alias("d"))).alias("lines"),
        bound_to(words_of(text), lambda w: F.struct(F.size(w).cast("long").alias("n"), repeated_words(w).alias("r"))).alias("words"),
    )
    found = found.select(id_col, "lang", "source", F.col("words.n").alias("n_words"), "word_chars", "n_symbols", (F.col("lines.n") - F.col("lines.d")).alias("n_dup_lines"), F.col("words.r").alias("n_repeat_words"), F.col("lines.n").alias("n_lines"))
    per = lambda x, scale, by: F.expr(f"({scale} * {x}) div greatest({by}, 1L)")
    return found.withColumns({
        "base_failed": (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED * F.col("n_words")),
        "m_symbols": per("n_symbols", "1000L", "n_words"),
        "m_word_length": per("word_chars", "100L", "n_words"),
        "m_dup_lines": per("n_dup_lines", "1000L", "n_lines"),
        "m_repeats": per("n_repeat_words", "1000L", "n_words"),
    })


def sketch(measured: DataFrame) -> DataFrame:
    """Mergeable sketches: lang, source, measure, bucket (a value rounded down to six significant bits), texts."""
    values = measured.where(~F.col("base_failed")).select("lang", "source", F.explode(F.array(*(F.struct(F.lit(m).alias("measure"), F.col(m).alias("v")) for m in SLACK))).alias("x")).select("lang", "source", "x.measure", "x.v")
    bucket = F.expr("shiftleft(shiftright(v, cast(greatest(length(bin(v)) - 6, 0) as int)), cast(greatest(length(bin(v)) - 6, 0) as int))")
    return values.groupBy("lang", "source", "measure", bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("texts"))


def deciles(sketches: DataFrame, keys: list[str]) -> DataFrame:
    """keys, measure, texts (total) and d1, d5, d9, read off the sketches merged by ``keys``."""
    merged = sketches.groupBy(*keys, "measure", "bucket").agg(F.sum("texts").alias("texts"))
    held = merged.groupBy(*keys, "measure").agg(F.sum("texts").alias("total"), F.sort_array(F.collect_list(F.struct("bucket", "texts"))).alias("h"))
    at = lambda k: F.expr(f"aggregate(h, named_struct('seen', 0L, 'q', cast(null as bigint)), (a, x) -> named_struct('seen', a.seen + x.texts, 'q', coalesce(a.q, if(10 * (a.seen + x.texts) >= {k} * total, x.bucket, null))), a -> a.q)")
    return held.select(*keys, "measure", "total", *(at(k).alias(f"d{k}") for k in DECILES))


def fences(sketches: DataFrame) -> DataFrame:
    """One row per language and source: the highest, and for word lengths also the lowest, value that passes."""
    drawn = lambda own, wide: [F.expr(f"({own}_total * {own}_d{k} + {PRIOR} * {wide}_d{k}) div ({own}_total + {PRIOR})").alias(f"{own}_d{k}") for k in DECILES]
    named = lambda df, name: df.withColumnsRenamed({"total": f"{name}_total", **{f"d{k}": f"{name}_d{k}" for k in DECILES}})
    # The overall sketch has one row per measure, so it goes to every task.
    overall = F.broadcast(named(deciles(sketches, []), "all").withColumnRenamed("measure", "a_measure"))
    by_lang = named(deciles(sketches, ["lang"]), "lang").join(overall, F.col("measure") == F.col("a_measure"))
    by_lang = by_lang.select(F.col("lang").alias("l_lang"), F.col("measure").alias("l_measure"), *drawn("lang", "all"))
    own = named(deciles(sketches, ["lang", "source"]), "own").join(by_lang, F.col("lang").eqNullSafe(F.col("l_lang")) & (F.col("measure") == F.col("l_measure")))
    own = own.select("lang", "source", "measure", *drawn("own", "lang"))
    slack = F.create_map(*(F.lit(x) for kv in SLACK.items() for x in kv))[F.col("measure")]
    each = own.select("lang", "source", "measure", F.expr(f"own_d9 + {SPREADS} * (own_d9 - own_d5)").alias("up"), F.expr(f"own_d1 - {SPREADS} * (own_d5 - own_d1)").alias("down"), slack.alias("slack"))
    hi, lo = F.col("up") + F.col("slack"), F.col("down") - F.col("slack")
    return each.groupBy("lang", "source").agg(*(F.max(F.when(F.col("measure") == m, hi)).alias(f"hi_{m}") for m in SLACK), F.max(F.when(F.col("measure") == "m_word_length", lo)).alias("lo_m_word_length"))


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """Measures, base_failed and kept of every row."""
    measured = settle(measure(docs, id_col, text_col, lang_col, source_col), "quality-measures")
    limits = fences(sketch(measured)).withColumnsRenamed({"lang": "f_lang", "source": "f_source"})
    joined = measured.join(limits, F.col("lang").eqNullSafe(F.col("f_lang")) & F.col("source").eqNullSafe(F.col("f_source")), "left")
    passes = F.col("m_word_length") >= F.col("lo_m_word_length")
    for m in SLACK:
        passes &= F.col(m) <= F.col(f"hi_{m}")
    return joined.select(id_col, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & F.coalesce(passes, F.lit(True))).alias("kept"))
