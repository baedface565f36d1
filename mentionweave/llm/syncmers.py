"""Document fingerprints from closed syncmers, with DataFrame functions only.

Words (runs of non-space characters) are hashed.  Of each k consecutive words the one of the
smallest hash is looked for; the k-mer is a closed syncmer if that word is its first or its last.
Whether a k-mer is chosen depends on the k-mer alone, so an edit
elsewhere changes nothing: shared passages keep their anchors.  A fingerprint is the sorted list of the hashes of
all of a text's distinct syncmers; ``size`` keeps the smallest alone, if given, and an edit may then drive out others.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, WindowSpec
from pyspark.sql import functions as F

from .common import columns_of, fresh

K = 4
SIZE = None


def _let(value: Column, body) -> Column:
    return F.transform(F.array(value), body)[0]


def word_hashes(text: Column) -> Column:
    return F.transform(F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(r"\S+"), F.lit(0)), lambda w: F.xxhash64(w))


def _grams(h: Column, k: int) -> Column:
    """The k-mers as arrays; a shorter text is one, an empty one has none."""
    n = F.size(h)
    return F.when(n >= k, F.transform(F.sequence(F.lit(1), F.greatest(n - k + 1, F.lit(1))), lambda i: F.slice(h, i, k))).when(n > 0, F.array(h)).otherwise(F.array().cast("array<array<bigint>>"))


def _closed(g: Column) -> Column:
    return _let(F.array_min(g), lambda m: (g[0] == m) | (F.element_at(g, -1) == m))


def anchors(docs: DataFrame, k: int = K, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, pos, anchor): the syncmers of each text with the number of their first word, from 1.

    Null and empty texts have none; a text of fewer than k words is one k-mer, and an anchor if closed.
    """
    grams = _let(word_hashes(F.col(text_col)), lambda h: F.transform(_grams(h, k), lambda g, i: F.struct((i + 1).cast("bigint").alias("pos"), F.xxhash64(g).alias("anchor"), _closed(g).alias("closed"))))
    return docs.select(F.col(id_col).alias("doc_id"), F.explode(F.filter(grams, lambda x: x["closed"])).alias("x")).select("doc_id", "x.pos", "x.anchor")


def located(text: Column, k: int = K, size: int | None = SIZE) -> Column:
    """struct<at: array<struct<pos, anchor>>, fp: array<bigint>>: every syncmer in text order with the number of its first word, from 1, and the fingerprint."""

    def grams(h: Column) -> Column:
        return F.transform(_grams(h, k), lambda g, i: F.struct((i + 1).alias("pos"), F.when(_closed(g), F.xxhash64(g)).alias("anchor")))

    def sketch(h: Column, at: Column) -> Column:
        found = F.sort_array(F.array_distinct(F.transform(at, lambda x: x["anchor"])))
        short = found if size is None else F.slice(found, 1, size)
        return F.when((F.size(at) == 0) & (F.size(h) > 0), F.array(F.xxhash64(h))).otherwise(short)

    both = lambda h: _let(F.filter(grams(h), lambda x: x["anchor"].isNotNull()), lambda at: F.struct(at.alias("at"), sketch(h, at).alias("fp")))
    return _let(word_hashes(text), both)


def fingerprint(text: Column, k: int = K, size: int | None = SIZE) -> Column:
    """array<bigint>, sorted.  Texts without a closed k-mer are hashed whole; without a word it is empty."""

    def sketch(h: Column) -> Column:
        chosen = F.sort_array(F.array_distinct(F.transform(F.filter(_grams(h, k), _closed), lambda g: F.xxhash64(g))))
        short = chosen if size is None else F.slice(chosen, 1, size)
        return _let(short, lambda s: F.when((F.size(s) == 0) & (F.size(h) > 0), F.array(F.xxhash64(h))).otherwise(s))

    return _let(word_hashes(text), sketch)


def likeness(a: Column, b: Column, size: int | None = SIZE) -> Column:
    """Share of two fingerprints: of the hashes of both together, or the ``size`` smallest, those in both; two empty ones are alike."""
    if size is None:
        common = F.size(F.array_intersect(a, b))
        return F.when((F.size(a) == 0) & (F.size(b) == 0), F.lit(1.0)).otherwise(_let(common, lambda c: c.cast("double") / F.greatest(F.size(a) + F.size(b) - c, F.lit(1))))
    both = F.slice(F.sort_array(F.array_union(a, b)), 1, size)
    shared = _let(both, lambda u: F.size(F.array_intersect(F.array_intersect(u, a), b)).cast("double") / F.greatest(F.size(u), F.lit(1)))
    return F.when((F.size(a) == 0) & (F.size(b) == 0), F.lit(1.0)).otherwise(shared)


def as_text(sketch: Column) -> Column:
    return F.array_join(F.transform(sketch, lambda x: F.lpad(F.lower(F.hex(x)), 16, "0")), "")


def fingerprints(docs: DataFrame, k: int = K, size: int | None = SIZE) -> DataFrame:
    """(doc_id, n_chars, fingerprint) of every text."""
    text = F.coalesce("text", F.lit(""))
    return docs.select("doc_id", F.char_length(text).cast("bigint").alias("n_chars"), as_text(fingerprint(text, k, size)).alias("fingerprint"))


def positional_matches(left: DataFrame, right: DataFrame, tolerance: int = 0, k: int = K) -> DataFrame:
    """(left_id, right_id, shift, n): anchors shared at positions that differ by ``shift`` words.

    Every place of an anchor counts on both sides: an anchor met r times on one and s times on the other gives r s rows
    before they are counted.  Meant for a stated query set on the left.
    """
    a = anchors(left, k).select("anchor", F.col("doc_id").alias("left_id"), F.col("pos").alias("p"))
    b = anchors(right, k).select("anchor", F.col("doc_id").alias("right_id"), F.col("pos").alias("q"))
    shift = F.col("q") - F.col("p")
    met = a.join(b, "anchor")
    if tolerance:
        met = met.where(F.abs(shift) <= tolerance)
    return met.groupBy("left_id", "right_id", shift.alias("shift")).agg(F.count("*").alias("n"))


def dealt_with_next(docs: DataFrame, columns: list[str], order: str = "doc_id") -> tuple[DataFrame, WindowSpec, int]:
    """Rows placed so that a window sees each row's successor in ascending ``order``; after the last comes the first.

    Gives the frame (``__range``, ``__late``: 0 for the row itself, else a copy that is a successor alone, ``__tie``), the window and the number of partitions.

    Rows are dealt to ranges of ``order`` whose lower ends are values of the
    column; the first row of a range is sent to the range before it too, marked, and the
    first of all to the last range.  No task sees more than a few ranges.
    Null comes first; equal values are ordered by a hash of the row.
    """
    spark = docs.sparkSession
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    wanted = min(4 * n, 20_000)
    stats = docs.agg(F.min(order).alias("low"), F.percentile_approx(order, [i / wanted for i in range(1, wanted)] or [0.5], 10 * wanted).alias("ends"), F.count_if(F.col(order).isNull()).alias("nulls")).first()
    ends = sorted({*(stats["ends"] or []), *([] if stats["low"] is None else [stats["low"]])})
    first = None if stats["nulls"] else stats["low"]
    width = max(int(len(ends) ** 0.5), 1)
    groups = [ends[i : i + width] for i in range(0, len(ends), width)] or [[]]
    heads = F.array(*[F.lit(g[0]).cast("bigint") for g in groups if g]).cast("array<bigint>")
    tails = F.array(*[F.array(*[F.lit(x).cast("bigint") for x in g]).cast("array<bigint>") for g in groups])
    key = F.col(order)
    coarse = F.greatest(F.size(F.filter(heads, lambda b: b <= key)), F.lit(1))
    inside = F.size(F.filter(F.element_at(tails, coarse), lambda b: b <= key))
    number = F.greatest((coarse - 1) * width + inside - 1, F.lit(0))
    none = F.array().cast("array<struct<range:int,late:int>>")
    place = lambda r, late: F.array(F.struct(r.cast("int").alias("range"), F.lit(late).alias("late")))
    starts = F.col(order).isin(ends) if ends else F.lit(False)
    r, p = fresh(docs, "__r", "__p")
    if clash := {"__range", "__late", "__tie"} & {c.lower() for c in docs.columns}:
        raise ValueError(f"columns {sorted(clash)} are made here")
    dealt = docs.withColumn(r, number).withColumn(
        p,
        F.explode(F.concat(
            place(F.col(r), 0),
            F.when(starts & (F.col(r) > 0), place(F.col(r) - 1, 1)).otherwise(none),
            F.when(F.col(order).eqNullSafe(F.lit(first)), place(F.lit(max(len(ends) - 1, 0)), 2)).otherwise(none),
        )),
    )
    tie = F.xxhash64(*[F.col(f"`{c}`") for c in columns])
    dealt = dealt.select(*columns_of(docs), F.col(f"{p}.range").alias("__range"), F.col(f"{p}.late").alias("__late"), tie.alias("__tie"))
    return dealt, Window.partitionBy("__range").orderBy("__late", F.col(order).asc_nulls_first(), "__tie"), n


def edited_likeness(docs: DataFrame, k: int = K, size: int | None = SIZE) -> DataFrame:
    """How the fingerprint stands up to an edit: the last half of each text replaced by the start of the next document's.

    Null texts are empty.  A single document is its own successor.  Columns: doc_id,
    n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next,
    anchors (every syncmer of the text itself with its position, in text order).
    """
    plain = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    dealt, order, n = dealt_with_next(plain, ["text"])
    lined = dealt.repartition(n, "__range").sortWithinPartitions("__range", "__late", F.col("doc_id").asc_nulls_first(), "__tie")
    own = lined.withColumn("x", located(F.col("text"), k, size)).select("*", F.col("x.fp").alias("fp"), F.col("x.at").alias("anchors"))
    ahead = own.select("doc_id", "text", "fp", "anchors", "__late", F.lead("text").over(order).alias("next_text"), F.lead("fp").over(order).alias("next_fp")).where("__late = 0")
    half = F.floor(F.col("n_chars") / 2).cast("int")
    edited = ahead.withColumn("n_chars", F.char_length("text").cast("bigint")).withColumn(
        "edited", F.concat(F.substring("text", F.lit(1), (F.col("n_chars") - half).cast("int")), F.substring("next_text", F.lit(1), half))
    )
    shown = edited.select("doc_id", "n_chars", "edited", "fp", "anchors", "next_fp", F.sha2("edited", 256).alias("edited_sha256")).withColumn("efp", fingerprint(F.col("edited"), k, size))
    return shown.select(
        "doc_id", "n_chars", "edited_sha256", as_text(F.col("fp")).alias("fingerprint"), as_text(F.col("efp")).alias("edited_fingerprint"),
        likeness(F.col("fp"), F.col("efp"), size).alias("near_edited"), likeness(F.col("fp"), F.col("next_fp"), size).alias("near_next"),
        "anchors",
    )
