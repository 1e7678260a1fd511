"""Benchmark decontamination by template canonicalisation, in DataFrame functions only.

Texts become templates: numbers, the units after them and names (capitalised words)
turn into typed placeholders; the rest is lower-cased without punctuation. A word of
the document agrees with one of the item if both are of one kind, or the same but for
capitals. An item of n words may differ from a passage in d words at most, so of any
d + 2 of its words at least two agree: its rarest so many are its seeds, each looked up
at every word of the documents, and a document, item and shift with two seeds is a
candidate. There the words of the whole item are compared, and each slot is checked:
one value of the item must stand for one value of the document throughout. Enough
agreement with consistent slots is a leak, also when the question came with other
numbers and names. No passage that the rule accepts is missed.

Null and empty texts match nothing. Items of fewer than `SHORT` words claim no
leak. Rows that share an id are
one document here, and those without an id another. Repeated items count each. Further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

from ..sources.tables import table, written
from .textblocks import few

#: Fewest words of an item, and seeds that must agree.
SHORT, VOTES = 3, 2
#: Agreeing words needed: a share of the item's words, and at least so many.
SHARE, LEAST = 0.6, 5
#: Seeds of the items, of 24 bytes, and words that may be broadcast; more are joined by shuffle.
MOST_SEEDS, MOST_WORDS = 500_000, 2_000_000
#: Placeholders, from Unicode's private use area.
NAME, NUMBER, UNIT = "\ue001", "\ue002", "\ue003"
UNITS = "°c|°f|mm|cm|m|km|mg|g|kg|t|ml|l|s|ms|min|h|hz|khz|mhz|ghz|w|kw|v|kb|mb|gb|tb|usd|eur|gbp|dollars?|euros?|cents?|hours?|minutes?|seconds?|days?|weeks?|months?|years?|meters?|metres?|miles?|feet|inches|grams?|kilograms?|pounds?|liters?|litres?|percent"


def canonical(text: Column, values: bool = False) -> Column:
    """The text's template, words parted by single spaces; with values, placeholders carry what they stand for."""
    own = (lambda group: group) if values else (lambda group: "")
    t = F.regexp_replace(F.coalesce(text, F.lit("")), r"(?<=\d)[.,:/](?=\d)", "")
    t = F.regexp_replace(t, r"\p{Lu}(?<!\p{L}\p{Lu})\p{Ll}++(?!\p{L})", NAME + own("$0"))
    t = F.regexp_replace(F.lower(t), rf"[^\p{{L}}\p{{N}}{NAME}]++", " ")
    t = F.regexp_replace(t, rf"(\d++) ?({UNITS})(?![\p{{L}}\p{{N}}])", f"{NUMBER}{own('$1')} {UNIT}{own('$2')}")
    return F.ltrim(F.regexp_replace(t, rf"\d++(?<![\p{{L}}{NUMBER}]\d{{1,30}})(?![\p{{L}}\p{{N}}])", NUMBER + own("$0")))


def words_of(canon: Column) -> Column:
    return F.filter(F.split(canon, " "), lambda w: w != "")


def kind(word: Column) -> Column:
    return F.when(word.substr(1, 1).isin(NAME, NUMBER, UNIT), word.substr(1, 1)).otherwise(word)


def bare(word: Column) -> Column:
    """The word without the mark of a name."""
    return F.translate(word, NAME, "")


def needed(n: Column, share: float) -> Column:
    """Words that must agree, of an item of n."""
    return F.greatest(F.ceil(n * share), F.least(F.lit(LEAST), n)).cast("int")


def seeds(items: DataFrame, share: float) -> DataFrame:
    """(no, at, word): the rarest words of each item, as many as may differ and `VOTES` more; placeholders come last."""
    each = items.select("no", F.size("raw").alias("n"), F.posexplode("raw").alias("at", "word"))
    rare = each.withColumn("times", F.count(F.lit(1)).over(Window.partitionBy(bare(F.col("word")))))
    order = Window.partitionBy("no").orderBy(kind(F.col("word")) != F.col("word"), "times", "at")
    return rare.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= F.col("n") - needed(F.col("n"), share) + VOTES).select("no", "at", "word")


def leaks(docs: DataFrame, benchmark: DataFrame, *, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", share: float = SHARE) -> DataFrame:
    """(key, item, n_words, n_agree, n_slots): the documents that hold an item, and which."""
    items = benchmark.select(F.col(item).alias("item"), words_of(canonical(F.col(item_text), True)).alias("raw")).filter(F.size("raw") >= SHORT).distinct()
    items = items.withColumn("no", F.xxhash64("item", "raw"))
    chosen = seeds(items, share)
    marked = kind(F.col("word")) != F.col("word")
    count, held_marks = chosen.agg(F.count(F.lit(1)), F.count_if(marked)).first()
    if not count:
        return docs.select(F.col(key), F.lit(None).cast(benchmark.schema[item].dataType).alias(item), *[F.lit(0).alias(c) for c in ("n_words", "n_agree", "n_slots")]).filter("false")
    rows = docs.select(F.xxhash64(key, text).alias("row"), F.col(key).alias("id"), F.col(text).alias("text")).filter(F.col("text").isNotNull())
    # a plain word stands for itself and the name spelled so; a placeholder for its kind, and a name for the plain word spelled so too
    name = F.col("word").startswith(NAME)
    theirs = chosen.select("no", "at", F.explode(F.when(name, F.array(F.lit(NAME), bare(F.col("word")))).when(marked, F.array(kind(F.col("word")))).otherwise(F.array("word", F.concat(F.lit(NAME), "word")))).alias("w"))
    theirs = theirs.select("no", "at", F.xxhash64("w").alias("h"))
    ours = rows.select("row", F.posexplode(words_of(canonical(F.col("text"), True))).alias("k", "word"))
    ours = ours.select("row", "k", F.explode(F.when(marked, F.array("word", kind(F.col("word")))).otherwise(F.array("word"))).alias("word")) if held_marks else ours
    side = F.broadcast(theirs) if count <= MOST_SEEDS else theirs
    votes = ours.select("row", "k", F.xxhash64("word").alias("h")).join(side, "h").groupBy("row", "no", (F.col("k") - F.col("at")).alias("shift")).agg(F.count(F.lit(1)).alias("votes"))
    sizes = items.select("no", F.size("raw").alias("n"))
    pairs = votes.filter(F.col("votes") >= VOTES).join(F.broadcast(sizes) if count <= MOST_SEEDS else sizes, "no")
    asked = written(pairs.groupBy("row").agg(F.collect_list(F.struct("no", "n", "shift")).alias("pairs")), "asked")
    held = rows.join(few(asked.select("row")), "row", "left_semi").join(asked, "row").select("id", "pairs", words_of(canonical(F.col("text"), True)).alias("words"))
    cut = lambda p: F.slice(F.col("words"), F.greatest(p["shift"], F.lit(0)) + 1, F.greatest(p["n"] + F.least(p["shift"], F.lit(0)), F.lit(0)))
    each = held.select("id", F.explode(F.transform("pairs", lambda p: F.struct(p["no"].alias("no"), p["shift"].alias("shift"), cut(p).alias("here")))).alias("p")).select("id", "p.*")
    small = items.agg(F.sum(F.size("raw"))).first()[0] <= MOST_WORDS
    known = items.select("no", "item", "raw")
    each = each.join(F.broadcast(known) if small else known, "no")
    each = each.select("id", "item", F.size("raw").alias("n_words"), F.arrays_zip(F.slice("raw", F.greatest(-F.col("shift"), F.lit(0)) + 1, F.size("here")).alias("a"), F.col("here").alias("b")).alias("z"))
    agree = each.select("id", "item", "n_words", F.filter("z", lambda p: (kind(p["a"]) == kind(p["b"])) | (bare(p["a"]) == bare(p["b"]))).alias("z"))
    slots = F.array_distinct(F.filter("z", lambda p: (kind(p["a"]) != p["a"]) & (kind(p["a"]) == kind(p["b"]))))
    judged = agree.select("id", "item", "n_words", F.size("z").alias("n_agree"), slots.alias("slots"))
    consistent = F.size("slots") == F.size(F.array_distinct(F.transform("slots", lambda s: s["a"])))
    kept = judged.filter(consistent & (F.col("n_agree") >= needed(F.col("n_words"), share)))
    out = kept.groupBy("id", "item").agg(F.max("n_words").alias("n_words"), F.max("n_agree").alias("n_agree"), F.max(F.size("slots")).alias("n_slots"))
    return out.select(F.col("id").alias(key), F.col("item").alias(item), "n_words", "n_agree", "n_slots")


def op8_template_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


QUERIES = {"op8_template_leaks": op8_template_leaks}
ORACLES: dict[str, str] = {}
