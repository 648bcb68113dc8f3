"""Benchmark decontamination by template windows; DataFrame functions only.

Texts are brought to templates: numbers, names (capitalised words inside a sentence) and units become typed placeholders, other
words are lowered and stripped of punctuation. Windows of `width` template words are hashed and joined with the benchmark's
windows. Of an item, the share of its windows found in a document is the coverage; where matched windows hold placeholders,
every benchmark value must stand for one value of the document throughout, as it does if the question's parameters were
changed and does not if the template matches by chance. Pairs with enough coverage and consistent slots are hits.

A document that is not consistent throughout may still hold an item once as it is and once more with other values, or next to
a chance match. Its matches are parted into occurrences by how far into the document the item is shifted: matches of one shift,
and runs of shifts whose gaps are at most an eighth, a quarter or half of the item's windows, which bridge inserted and left
out words. The pair is a hit if any occurrence has enough coverage by itself and is consistent; the fullest one is reported.

The benchmark's window table is broadcast only if it is under `broadcast_rows` rows; otherwise both sides are shuffled by hash and
a salt, so a window that most documents share is no hot key.
Only id, position and hash leave a document's row. Pairs are counted per (document, item), so a passage that many documents
share is no hot key.

Items of fewer than `width` words are windows of their own length. Windows that are mostly placeholders are not used, unless an
item has no others. Null or empty texts have no windows; items without words match nothing. Null ids take no part. Rows that
repeat a document are one; items with equal texts are each reported.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, join_few

# Units of measure that are replaced after a number.
UNITS = (
    "mm", "cm", "m", "km", "mg", "g", "kg", "ml", "l", "s", "sec", "seconds", "min", "minutes", "h", "hour", "hours", "day", "days", "week", "weeks", "month", "months", "year", "years",
    "inch", "inches", "ft", "feet", "foot", "yard", "yards", "mile", "miles", "mph", "lb", "lbs", "pound", "pounds", "oz", "ounces", "dollar", "dollars", "euro", "euros", "cent", "cents", "percent", "degrees",
)

NAME, NUMBER, UNIT = "<name>", "<num>", "<unit>"
_NAME = r"\p{Lu}(?<=[\p{L}\p{N},;] \p{Lu})(?=\p{Ll})[\p{L}\p{M}'-]*"
_NUMBER = r"[0-9](?<![\p{L}\p{N}][0-9])[0-9]*(?:[.,:/][0-9]+)*"
_UNIT = rf"(?i)(?<=<num> ?)(?:{'|'.join(sorted(UNITS, key=len, reverse=True))})(?![\p{{L}}\p{{N}}])"


def raw_words(text: Column) -> Column:
    return F.split(F.trim(F.regexp_replace(F.coalesce(text, F.lit("")), r"\s+", " ")), " ")


def template_words(text: Column) -> Column:
    """Words of the template, one for each word of raw_words."""
    t = F.trim(F.regexp_replace(F.coalesce(text, F.lit("")), r"\s+", " "))
    t = F.regexp_replace(t, _NAME, NAME)
    t = F.regexp_replace(t, _NUMBER, NUMBER)
    t = F.when(F.contains(t, F.lit(NUMBER)), F.regexp_replace(t, _UNIT, UNIT)).otherwise(t)
    return F.split(F.regexp_replace(F.lower(t), r"[^\p{L}\p{M}\p{N}<> ]+", ""), " ")


def _hashes(words: Column, width: int) -> Column:
    """Hash of the window that begins at each word; none if there are fewer words."""
    return F.when(F.size(words) >= width, F.transform(F.sequence(F.lit(0), F.size(words) - width), lambda i: F.xxhash64(*[F.get(words, i + k) for k in range(width)]))).otherwise(F.array().cast("array<bigint>"))


def _is_slot(w: Column) -> Column:
    return w.contains("<")


def item_windows(benchmark: DataFrame, width: int, id_col: str, text_col: str) -> DataFrame:
    """item_id, n (windows of the item), len (window length), at, hash, slots (offset, value) for the windows in use."""
    items = benchmark.filter(F.col(id_col).isNotNull()).select(F.col(id_col).alias("item_id"), template_words(F.col(text_col)).alias("t"), raw_words(F.col(text_col)).alias("r")).filter("size(t) > 1 or t[0] <> ''")
    items = items.dropDuplicates(["item_id"]).withColumn("len", F.least(F.size("t"), F.lit(width)))
    lengths = [r["len"] for r in items.select("len").distinct().collect()]
    hashed = F.lit(None).cast("array<bigint>")
    for n in lengths:
        hashed = F.when(F.col("len") == n, _hashes(F.col("t"), n)).otherwise(hashed)
    w = items.select("item_id", "len", "t", "r", F.posexplode(hashed).alias("at", "hash"))
    part = F.slice("t", F.col("at") + 1, F.col("len"))
    w = w.withColumn("slots", F.filter(F.transform(part, lambda x, i: F.struct(i.alias("offset"), F.when(_is_slot(x), F.lower(F.get(F.col("r"), F.col("at") + i))).alias("value"))), lambda s: s["value"].isNotNull()))
    w = w.withColumn("mostly", F.size("slots") * 2 > F.col("len"))
    useful = w.groupBy("item_id").agg(F.count_if(~F.col("mostly")).alias("useful"), F.count("*").alias("all"))
    w = w.join(useful, "item_id").filter("not mostly or useful = 0")
    return w.select("item_id", F.when(F.col("useful") > 0, F.col("useful")).otherwise(F.col("all")).alias("n"), "len", "at", "hash", "slots")


def _judged(covered: DataFrame, held: DataFrame, key: list[str]) -> DataFrame:
    """covered with the number of benchmark values that stand for several values of the document (broken), and for one other (substituted)."""
    per_value = held.groupBy(*key, "value").agg(F.min("own").alias("a"), F.max("own").alias("b"))
    per_key = per_value.groupBy(*key).agg(F.count_if(F.col("a") != F.col("b")).alias("broken"), F.count_if((F.col("a") == F.col("b")) & (F.col("a") != F.col("value"))).alias("substituted"))
    return covered.join(per_key, key, "left").withColumn("substituted", F.coalesce("substituted", F.lit(0))).withColumn("broken", F.coalesce("broken", F.lit(0)))


def _occurrences(shifted: DataFrame) -> DataFrame:
    """The run that each shift of a pair (id, item_id) belongs to, for each level of gaps that a run bridges."""
    gaps = F.array(F.lit(0), *[F.floor(F.col("n") / d).cast("int") for d in (8, 4, 2)])
    levels = shifted.select("id", "item_id", "n", "shift").distinct().select("id", "item_id", "shift", F.posexplode(gaps).alias("level", "gap"))
    pair = Window.partitionBy("id", "item_id", "level").orderBy("shift")
    begins = levels.withColumn("begins", (F.col("shift") - F.lag("shift").over(pair) > F.col("gap")).cast("int"))
    return begins.select("id", "item_id", "shift", "level", F.coalesce(F.sum("begins").over(pair), F.lit(0)).alias("run"))


def contaminated(docs: DataFrame, benchmark: DataFrame, *, width: int = 8, coverage: float = 0.5, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", broadcast_rows: int = 2_000_000) -> DataFrame:
    """id, item_id, n_matched, n_windows, coverage, substituted (slots whose values differ) for every hit."""
    windows = cut(item_windows(benchmark, width, item_col, item_text_col))
    lengths = sorted(r["len"] for r in windows.select("len").distinct().collect())
    if not lengths:
        return docs.sparkSession.createDataFrame([], f"`{id_col}` {dict(docs.dtypes)[id_col]}, item_id long, n_matched long, n_windows long, coverage double, substituted long")
    templates = docs.filter(F.col(id_col).isNotNull()).select(F.col(id_col).alias("id"), template_words(F.col(text_col)).alias("t"))
    if len(lengths) == 1:
        seen = templates.select("id", F.lit(lengths[0]).alias("len"), F.posexplode(_hashes(F.col("t"), lengths[0])).alias("place", "hash"))
    else:  # templates are made once, whatever the number of window lengths
        of_length = lambda n: F.transform(_hashes(F.col("t"), n), lambda h, at: F.struct(F.lit(n).alias("len"), at.alias("place"), h.alias("hash")))
        seen = templates.select("id", F.inline(F.concat(*map(of_length, lengths))))
    matches = cut(join_few(seen, windows.select("hash", "item_id", "n", "len", "at"), ["hash", "len"], most=broadcast_rows).select("id", "item_id", "n", "len", "at", "place"))
    covered = matches.groupBy("id", "item_id", "n").agg(F.count_distinct("at").alias("n_matched")).filter(F.col("n_matched") >= coverage * F.col("n"))
    shift = F.col("place") - F.col("at")
    slots = windows.filter("size(slots) > 0").select("item_id", "at", F.explode("slots").alias("slot"))
    needed = matches.join(covered, ["id", "item_id"], "left_semi").join(slots, ["item_id", "at"]).select("id", "item_id", shift.alias("shift"), (F.col("place") + F.col("slot.offset")).alias("word"), F.col("slot.value").alias("value")).distinct()
    needed = cut(needed)
    if needed.isEmpty():
        hits = covered.withColumn("substituted", F.lit(0).cast("long"))
    else:
        texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(needed.select("id").distinct(), "id", "left_semi").dropDuplicates(["id"]).select("id", raw_words(F.col("text")).alias("r"))
        bare = lambda c: F.regexp_replace(F.lower(c), r"[^\p{L}\p{M}\p{N}]+", "")
        held = cut(needed.join(texts, "id").select("id", "item_id", "shift", bare(F.col("value")).alias("value"), bare(F.get("r", "word")).alias("own")))
        judged = cut(_judged(covered, held, ["id", "item_id"]))
        hits = judged.filter("broken = 0").drop("broken")
        broken = judged.filter("broken > 0").select("id", "item_id")
        if not broken.isEmpty():
            shifted = matches.join(broken, ["id", "item_id"], "left_semi").select("id", "item_id", "n", "at", shift.alias("shift"))
            places = ["id", "item_id", "level", "run"]
            of_shift = cut(_occurrences(shifted))
            inside = shifted.join(of_shift, ["id", "item_id", "shift"]).groupBy(*places, "n").agg(F.count_distinct("at").alias("n_matched")).filter(F.col("n_matched") >= coverage * F.col("n"))
            single = _judged(inside, held.join(of_shift, ["id", "item_id", "shift"]), places).filter("broken = 0")
            best = single.groupBy("id", "item_id", "n").agg(F.max(F.struct("n_matched", (-F.col("substituted")).alias("minus"))).alias("m"))
            hits = hits.unionByName(best.select("id", "item_id", "n", F.col("m.n_matched").alias("n_matched"), (-F.col("m.minus")).alias("substituted")))
    return hits.select(F.col("id").alias(id_col), "item_id", "n_matched", F.col("n").cast("long").alias("n_windows"), (F.col("n_matched") / F.col("n")).alias("coverage"), F.col("substituted").cast("long").alias("substituted"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The rows of docs without a hit, all columns as they are. Rows with a null id stay."""
    hits = cut(contaminated(docs.select(id_col, text_col), benchmark, id_col=id_col, text_col=text_col, **options).select(F.col(id_col).alias("hit_id")).distinct())
    return docs.join(hits, docs[id_col] == hits["hit_id"], "left_anti")
