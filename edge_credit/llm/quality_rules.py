"""Quality rules with thresholds that adapt to each language and source, in DataFrame operators only.

Every document's measures are whole numbers. A mergeable quantile sketch for each (language, source) and measure
is a table of counts by bucket: a value keeps its leading eight bits, so a bucket's relative width is below 1 %,
any two sketches merge by adding counts, and the result doesn't depend on the order of rows, tasks or retries.
Groups of few documents borrow: their sketch is merged with their language's, and that one with the whole
table's. Thresholds are fences around the quartiles (``FENCE`` interquartile ranges beyond them, and never
tighter than the slack of a measure), joined back to the documents.

Edge cases: null language or source is a group of its own; a null or empty text has no words and fails the base
rule; ties fall into one bucket; repeated rows count as often as they come; an empty table gives no rows; the
filter passes all columns through, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edge_credit.llm.support import SPACE_CLASS, WORD_CLASS, cut, fresh_name, text_or_empty

SYMBOLS = "#*$%&|<>"
LEAST_GROUP = 200
FENCE = 4
#: Measure -> slack: how far from the quartiles a threshold lies at least. Shares are in thousandths.
MEASURES = {"word_length": 2000, "symbol_share": 60, "dup_line_share": 300}


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, f"{SPACE_CLASS}+"), lambda w: w != "")


def bound(value: Column, body) -> Column:
    """``body`` of a value that is worked out once, however often ``body`` uses it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def covered_words(hashes: str) -> Column:
    """How many words the windows cover that occur twice or more. Windows are 64-bit hashes in order. Most texts
    repeat none, which a hash set tells; else one sort brings equal ones together, and a place that is marked
    covers three words, or fewer where the next one begins."""
    ranked = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    again = bound(ranked, lambda s: F.filter(s, lambda x, k: F.coalesce(x["h"] == F.get(s, k - 1)["h"], F.lit(False)) | F.coalesce(x["h"] == F.get(s, k + 1)["h"], F.lit(False))))
    places = F.sort_array(F.transform(again, lambda x: x["i"]))
    start = F.struct(F.lit(-3).alias("last"), F.lit(0).cast("long").alias("n"))
    total = F.aggregate(places, start, lambda acc, i: F.struct(i.alias("last"), (acc["n"] + F.least(F.lit(3), i - acc["last"])).alias("n")), lambda acc: acc["n"])
    return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), F.lit(0).cast("long")).otherwise(total)


def base_measures(documents: DataFrame, *keep: str) -> DataFrame:
    """``keep`` columns and n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed of each row."""
    text = text_or_empty()
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(WORD_CLASS))
    first = documents.select(*keep, words_of(text).alias("_words"), (F.length(text) - F.length(F.regexp_replace(text, f"[{SYMBOLS}]", ""))).cast("long").alias("n_symbols"), lines.alias("_lines"))
    windows = F.slice(F.transform("_words", lambda w, i: F.xxhash64(w, F.get("_words", i + 1), F.get("_words", i + 2))), F.lit(1), F.greatest(F.size("_words") - 2, F.lit(0)))
    counted = first.select(
        *keep, F.size("_words").cast("long").alias("n_words"), F.length(F.array_join("_words", "")).cast("long").alias("word_chars"), "n_symbols",
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"), windows.alias("_hashes"),
    )
    done = counted.select(*keep, "n_words", "word_chars", "n_symbols", "n_dup_lines", covered_words("_hashes").alias("n_repeat_words"))
    return done.withColumn("base_failed", (F.col("n_words") < 50) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 50))


def adaptive_measures() -> dict[str, Column]:
    """Whole-number measures that thresholds adapt to."""
    return {
        "word_length": F.expr("if(n_words = 0, 0, word_chars * 1000 div n_words)"),
        "symbol_share": F.expr("if(word_chars = 0, 0, n_symbols * 1000 div word_chars)"),
        "dup_line_share": F.expr("if(n_words = 0, 0, n_dup_lines * 10000 div n_words)"),
    }


def bucket(value: str) -> Column:
    """The lower end of a value's bucket: its leading eight bits."""
    width = f"greatest(length(bin({value})) - 8, 0)"
    return F.expr(f"shiftleft(shiftright({value}, {width}), {width})")


def sketches(measured: DataFrame, lang: str, source: str) -> DataFrame:
    """``lang, source, measure, bucket, n``: counts of documents by bucket, those of the base rule left out."""
    named = F.explode(F.array(*[F.struct(F.lit(m).alias("measure"), c.cast("long").alias("v")) for m, c in adaptive_measures().items()]))
    long = measured.where(~F.col("base_failed")).select(F.col(lang).alias("lang"), F.col(source).alias("source"), named.alias("x")).select("lang", "source", "x.measure", "x.v")
    return long.select("lang", "source", "measure", bucket("v").alias("bucket")).groupBy("lang", "source", "measure", "bucket").agg(F.count(F.lit(1)).alias("n"))


def merged(parts: DataFrame) -> DataFrame:
    """Each group's own sketch where it has enough documents, else merged with its language's, or with all."""
    group, language = Window.partitionBy("lang", "source", "measure"), Window.partitionBy("lang", "measure")
    sized = parts.withColumn("own", F.sum("n").over(group)).withColumn("shared", F.sum("n").over(language))
    groups = sized.select("lang", "source", "measure", "own", "shared").distinct()
    own = sized.where(F.col("own") >= LEAST_GROUP).select("lang", "source", "measure", "bucket", "n")
    small = groups.where(F.col("own") < LEAST_GROUP)
    by_lang = parts.groupBy("lang", "measure", "bucket").agg(F.sum("n").alias("n"))
    whole = parts.groupBy("measure", "bucket").agg(F.sum("n").alias("n"))
    s, b = small.where(F.col("shared") >= LEAST_GROUP).alias("s"), by_lang.alias("b")
    lent = s.join(b, F.col("s.lang").eqNullSafe(F.col("b.lang")) & (F.col("s.measure") == F.col("b.measure"))).select("s.lang", "s.source", "s.measure", "b.bucket", "b.n")
    least = small.where(F.col("shared") < LEAST_GROUP).join(whole, "measure").select("lang", "source", "measure", "bucket", "n")
    return own.unionByName(lent).unionByName(least)


def thresholds(measured: DataFrame, lang: str = "lang", source: str = "source") -> DataFrame:
    """``lang, source`` and a low and a high bound of each measure, from the quartiles of its sketch."""
    order = Window.partitionBy("lang", "source", "measure").orderBy("bucket").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    total = F.sum("n").over(Window.partitionBy("lang", "source", "measure"))
    ranked = merged(sketches(measured, lang, source)).withColumn("upto", F.sum("n").over(order)).withColumn("total", total)
    quartiles = ranked.groupBy("lang", "source", "measure").agg(F.min(F.when(F.col("upto") * 4 >= F.col("total"), F.col("bucket"))).alias("q1"), F.min(F.when(F.col("upto") * 4 >= F.col("total") * 3, F.col("bucket"))).alias("q3"))
    aggs = []
    for m, slack in MEASURES.items():
        reach = F.greatest((F.col("q3") - F.col("q1")) * FENCE, F.lit(slack))
        mine = F.col("measure") == m
        aggs += [F.max(F.when(mine, F.col("q1") - reach)).alias(f"{m}_low"), F.max(F.when(mine, F.col("q3") + reach)).alias(f"{m}_high")]
    return quartiles.groupBy("lang", "source").agg(*aggs)


def judge(documents: DataFrame, *keep: str) -> DataFrame:
    """``keep`` columns, the base measures and ``kept``: false if the base rule or an adaptive threshold says so.

    The threshold table has one row for each (language, source). It is joined by hash, and as a broadcast only
    where Spark finds it small enough."""
    lang, source = fresh_name(documents, "lang"), fresh_name(documents, "source")
    named = documents.withColumn(lang, F.col("lang").cast("string")).withColumn(source, F.col("source").cast("string"))
    measured = cut(base_measures(named, *keep, lang, source))
    bounds = thresholds(measured, lang, source).alias("t")
    inside = F.lit(True)
    for m, c in adaptive_measures().items():
        inside = inside & F.coalesce(c.between(F.col(f"t.{m}_low"), F.col(f"t.{m}_high")), F.lit(True))
    joined = measured.join(bounds, F.col(lang).eqNullSafe(F.col("t.lang")) & F.col(source).eqNullSafe(F.col("t.source")), "left")
    return joined.select(*[F.col(f"`{c}`") for c in keep], "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & inside).alias("kept"))


def keep_documents(documents: DataFrame) -> DataFrame:
    """``documents``, all columns as they are, without those that the rules reject."""
    kept = fresh_name(documents, "kept")
    whole = fresh_name(documents, "row")
    packed = documents.withColumn(whole, F.struct(*[F.col(f"`{c}`") for c in documents.columns]))
    judged = judge(packed.select(whole, *[f"{whole}.{c}" for c in ("lang", "source", "text")]), whole)
    return judged.withColumnRenamed("kept", kept).where(kept).select(f"{whole}.*")
