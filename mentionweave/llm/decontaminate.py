"""Benchmark decontamination with DataFrame functions only.

A window is ``n`` consecutive words of a benchmark item (a shorter item is one
window).  Every text is read once.  At a stride, short blocks of its words are looked up in
a hash set of all blocks of that length of the benchmark's windows, which is broadcast while it is
within a checked size.  Block length b and stride s satisfy b + s = window + 1, so each
occurrence of a window holds one block that is looked up, and is
tied to the first of them.  Only the few words around a found block go on; there each window is
compared as text (no hash decides).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, columns_of, fresh

#: Words before lower-casing A-Z: all but ASCII characters other than digits and letters.
WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
#: Bytes of windows with their items, and of their blocks, that are broadcast at most; a larger side is joined by a shuffle.
MAX_BROADCAST = 200_000_000
#: Bytes of a row of a broadcast table besides its text.
ROW = 64


def words_of(text: Column) -> Column:
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(WORD), F.lit(0))


def benchmark_windows(benchmark: DataFrame, n: int = 10, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """(width, words, items): each distinct window, lower-cased, with the ids of its items."""
    item = benchmark.select(F.col(id_col).alias("item"), F.split(ascii_lower(F.array_join(words_of(F.col(text_col)), " ")), " ").alias("w"), F.size(words_of(F.col(text_col))).alias("m")).where("m > 0")
    width = F.least(F.col("m"), F.lit(n))
    starts = F.sequence(F.lit(1), F.col("m") - width + 1)
    return (
        item.select("item", width.alias("width"), F.explode(F.transform(starts, lambda i: F.slice("w", i, F.least(F.col("m"), F.lit(n))))).alias("words"))
        .groupBy("width", F.array_join("words", " ").alias("window"))
        .agg(F.collect_set("item").alias("items"))
    )


def _block(width: int) -> tuple[int, int]:
    b = (width + 1) // 2
    return b, width + 1 - b


def _key(words: Column, at: Column, length: int) -> Column:
    # full lower-casing here: equal after lower-casing A-Z implies equal after it
    return F.xxhash64(F.lower(F.array_join(F.slice(words, at, length), " ")))


def _keyed(length: int):
    return lambda i: _key(F.col("w"), i, length)


def _looked(width: int, length: int):
    return lambda i: F.struct(F.lit(width).alias("width"), i.alias("at"), _key(F.col("words"), i, length).alias("key"))


def _window(width: int):
    return lambda p: F.struct(p.alias("start"), F.array_join(F.slice("words", p, width), " ").alias("window"))


def window_hits(docs: DataFrame, benchmark: DataFrame, n: int = 10, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per (doc_id, text): __h, n_words, copies, hits (array of start, width), items.

    ``start`` counts words from 1.  Repeated rows are folded; ``copies`` tells how many there
    were.  A text of null has no words.
    """
    windows = benchmark_windows(benchmark, n).cache()
    try:
        sizes = F.sum(F.octet_length("window") + 16 * F.size("items") + ROW)
        counted = windows.groupBy("width").agg(F.count("*").alias("n"), sizes.alias("bytes")).collect()  # at most n rows
    finally:
        windows.unpersist()
    widths = sorted(r["width"] for r in counted)
    within = lambda size: F.broadcast if size <= MAX_BROADCAST else lambda x: x
    hint = within(sum(r["bytes"] for r in counted))
    block_hint = within(sum(r["n"] * (r["width"] + 1 - _block(r["width"])[0]) * ROW for r in counted))
    sentinel = F.struct(F.lit(0).alias("width"), F.lit(0).alias("at"), F.lit(None).cast("bigint").alias("key"))
    parts, blocks = [F.array(sentinel)], None
    for width in widths:
        b, s = _block(width)
        looked = F.when(
            F.col("n_words") >= width,
            F.transform(F.sequence(F.lit(1), F.greatest(F.col("n_words") - b + 1, F.lit(1)), F.lit(s)), _looked(width, b)),
        ).otherwise(F.array().cast("array<struct<width:int,at:int,key:bigint>>"))
        parts.append(looked)
        mine = windows.where(F.col("width") == width).select(F.split("window", " ").alias("w"))
        mine = mine.select(F.lit(width).alias("b_width"), F.explode(F.transform(F.sequence(F.lit(1), F.lit(width - b + 1)), _keyed(b))).alias("b_key"))
        blocks = mine if blocks is None else blocks.unionByName(mine)
    texts = docs.select(F.col(id_col).alias("__id"), F.xxhash64(text_col).alias("__h"), words_of(F.col(text_col)).alias("words")).withColumn("n_words", F.size("words"))
    if blocks is None:
        return texts.groupBy("__id", "__h").agg(F.max("n_words").alias("n_words"), F.count("*").alias("copies")).withColumns({"hits": F.array().cast("array<struct<start:int,width:int>>"), "items": F.array().cast("array<bigint>")})
    looked = texts.withColumn("x", F.explode(F.concat(*parts)))
    found = looked.join(block_hint(blocks.distinct()), (F.col("x.width") == F.col("b_width")) & (F.col("x.key") == F.col("b_key")), "left").where("x.width = 0 OR b_key IS NOT NULL")
    # of a found block: the windows whose first block it is, within the text
    around, first = [], F.col("x.at")
    for width in widths:
        _, s = _block(width)
        low = F.greatest(first - s + 1, F.lit(1))
        high = F.least(first, F.col("n_words") - width + 1)
        near = F.transform(F.sequence(low, F.greatest(high, low)), _window(width))
        around.append((width, F.when(high >= low, near).otherwise(F.array().cast("array<struct<start:int,window:string>>"))))
    choice = F.array(F.struct(F.lit(0).alias("start"), F.lit(None).cast("string").alias("window")))
    for width, value in around:
        choice = F.when(F.col("x.width") == width, value).otherwise(choice)
    tried = found.select("__id", "__h", "n_words", F.col("x.width").alias("width"), F.explode(choice).alias("y"))
    tried = tried.select("__id", "__h", "n_words", "width", F.col("y.start").alias("start"), ascii_lower(F.col("y.window")).alias("window"))
    verified = tried.join(hint(windows.select(F.col("width").alias("v_width"), F.col("window").alias("v_window"), "items")), (F.col("width") == F.col("v_width")) & (F.col("window") == F.col("v_window")), "left").where("width = 0 OR v_window IS NOT NULL")
    return verified.groupBy("__id", "__h").agg(
        F.max("n_words").alias("n_words"),
        F.count_if(F.col("width") == 0).alias("copies"),
        F.collect_set(F.when(F.col("width") > 0, F.struct("start", "width"))).alias("hits"),
        F.array_distinct(F.flatten(F.collect_set("items"))).alias("items"),
    )


def _covered(hits: Column) -> Column:
    """Positions inside any of the intervals."""
    zero = F.struct(F.lit(0).alias("end"), F.lit(0).alias("n"))

    def step(acc: Column, x: Column) -> Column:
        last = x["start"] + x["width"] - 1
        return F.struct(F.greatest(acc["end"], last).alias("end"), (acc["n"] + F.greatest(F.lit(0), last - F.greatest(acc["end"], x["start"] - 1))).alias("n"))

    return F.aggregate(F.array_sort(hits), zero, step, lambda acc: acc["n"])


def contamination(docs: DataFrame, benchmark: DataFrame, n: int = 10) -> DataFrame:
    """Per document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated.

    A row of ``docs`` gives a row, repeated rows included.  Null or empty texts and an empty
    benchmark give no hits.  Only ``doc_id`` and ``text`` are read; other columns of whatever names don't matter.
    Items of null id count as hits but aren't listed.
    """
    found = window_hits(docs, benchmark, n)
    items = F.array_sort(F.transform("items", lambda i: i.cast("string")))
    out = found.select(
        F.col("__id").alias("doc_id"),
        F.col("n_words").cast("bigint").alias("n_words"),
        _covered(F.col("hits")).cast("bigint").alias("n_hit"),
        F.size("items").cast("bigint").alias("n_items"),
        F.sha2(F.array_join(items, ","), 256).alias("items_sha256"),
        (F.size("hits") > 0).alias("contaminated"),
        F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("copy"),
    )
    return out.drop("copy")


def decontaminate(docs: DataFrame, benchmark: DataFrame, n: int = 10, mode: str = "drop", replacement: str = "") -> DataFrame:
    """``docs`` without what the benchmark has; all columns of ``docs`` stay.

    mode ``drop``: documents with a hit go.  mode ``spans``: from the first to the last
    character of each run of hit words the text is replaced; the rest stays to the
    character.  Clean documents are untouched in both.
    """
    key, own_id, own_key, hits, pos = fresh(docs, "__key", "__id", "__h", "__hits", "__pos")
    found = window_hits(docs, benchmark, n).where(F.size("hits") > 0).select(F.col("__id").alias(own_id), F.col("__h").alias(own_key), F.col("hits").alias(hits))
    keyed = docs.withColumn(key, F.xxhash64("text"))
    on = F.col("doc_id").eqNullSafe(F.col(own_id)) & (F.col(key) == F.col(own_key))
    if mode == "drop":
        return keyed.join(found, on, "left_anti").drop(key)
    if mode != "spans":
        raise ValueError(f"mode {mode!r}")
    # words and the gaps before them alternate; a hit word goes with the gap before it if the word before is hit too
    gaps = F.split("text", WORD, -1)
    words = words_of(F.col("text"))
    at = F.array_distinct(F.flatten(F.transform(hits, lambda x: F.sequence(x["start"], x["start"] + x["width"] - 1))))
    marked = keyed.join(found, on, "left").withColumn(pos, F.when(F.size(hits) > 0, at))
    lit = F.lit(replacement)
    pieces = F.transform(
        F.arrays_zip(F.sequence(F.lit(1), F.size(words)).alias("i"), words.alias("w"), F.slice(gaps, 1, F.size(words)).alias("g")),
        lambda z: F.when(F.array_contains(pos, z["i"]), F.when(F.array_contains(pos, z["i"] - 1), F.lit("")).otherwise(F.concat(z["g"], lit))).otherwise(F.concat(z["g"], z["w"])),
    )
    cut = F.concat(F.array_join(pieces, ""), F.element_at(gaps, -1))
    return marked.withColumn("text", F.when(F.col(pos).isNotNull(), cut).otherwise(F.col("text"))).select(*columns_of(docs))
