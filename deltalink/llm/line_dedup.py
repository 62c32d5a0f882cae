"""Fuzzy line deduplication: MinHash of character shingles, banding, exact Jaccard, union-find, one line each.

DataFrame functions only. Lines are normalised once and distinct lines are kept in a table that is bucketed by
line, so that their shingles are hashed, sampled and aggregated into band keys without an exchange; the whole
of it is one generated stage. Texts go to the exact check, which is the only step that builds a line's set.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.components import connected
from ..session import cut, cut_bucketed, discard, release
from . import similar_sets

_SPACES = "\t\x0b\x0c\r"
_SLOTS = 16  # a long line's shingle stands for one of so many bands


def clean_line(line: Column) -> Column:
    """Lower case, each run of white space one space, none at the ends."""
    spaced = F.translate(line, _SPACES, " " * len(_SPACES))
    single = F.when(F.contains(spaced, F.lit("  ")), F.regexp_replace(spaced, " {2,}", " ")).otherwise(spaced)
    return F.trim(F.lower(single))


def _bind(value: Column, body) -> Column:
    """Evaluate ``value`` once for ``body``."""
    return F.element_at(F.transform(F.array(value), body), 1)


def char_shingles(line: Column, width: int) -> Column:
    """The hashes of all runs of ``width`` characters (UTF-16 units), repeats included; a shorter line is its own only run."""

    def runs(units: Column) -> Column:
        starts = F.sequence(F.lit(1), F.greatest(F.lit(1), F.octet_length(units) - (2 * width - 1)), F.lit(2))
        return F.transform(starts, lambda i: F.xxhash64(F.substring(units, i, F.lit(2 * width))))

    return _bind(F.encode(line, "UTF-16BE"), runs)


def _places_and_lines(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, content, line_no, line_id, line): every line that has a word, as :func:`clean_line` leaves it.

    A line's place is its document's id, a hash of the document's text and the line's number, so that rows
    with one id, or none, and different texts have places of their own.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    # Whatever holds for the whole document is made before its lines are: below a generator it would be made for each line.
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("content"), F.split(text, "\n").alias("raws"))
    raw = own.select("doc_id", "content", F.posexplode("raws").alias("line_no", "raw")).where(F.col("raw").rlike(r"[^\x20\x09-\x0D]"))
    return raw.withColumn("line", clean_line(F.col("raw"))).select("doc_id", "content", "line_no", F.xxhash64("line").alias("line_id"), "line")


def _place() -> Column:
    return F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "content", "line_no")


def bands_of(lines: DataFrame, width: int, bands: int, load: int) -> DataFrame:
    """(line_id, bucket): the band keys of distinct lines (line_id, line). Lines that share one are to be compared.

    MinHash by thresholds: a band takes the hashes under a limit that leaves ``load`` to twice ``load`` of a line's
    shingles, and its key is made of them: their least hash and three sets of bits, which repeats of a shingle
    don't change. All of the band's shingles being common has the probability of a row of that many MinHash
    values. The limit halves where the number of shingles doubles; lines near such a step have the keys of
    both sides. A long line's shingle stands for one band at most, a short line's for any of them.
    """
    units = F.encode("line", "UTF-16BE")
    count = F.greatest(F.lit(1), F.expr("octet_length(units) div 2") - (width - 1)).cast("int")
    sized = lines.select("line_id", units.alias("units")).select("line_id", "units", count.alias("n"))
    # The lower level takes twice the share; a line near the step to it has that level's keys as well.
    sized = sized.select("line_id", "units", "n", (F.length(F.bin("n")) - 1).alias("level"))
    step = (F.col("level") > 0) & (4 * F.col("n") < 5 * F.expr("shiftleft(1, level)"))
    sized = sized.select("line_id", "units", "n", "level", F.when(step, F.col("level") - 1).otherwise(F.col("level")).alias("lower"))
    long_line = F.col("level") >= (_SLOTS * load).bit_length()
    spot = lambda h: F.expr(f"shiftrightunsigned({h}, 24)")  # noqa: E731  of 40 bits
    starts = F.explode(F.sequence(F.lit(1), 2 * F.col("n") - 1, F.lit(2)))
    # A list of one: filters on h then read it instead of hashing again.
    hashed = F.explode(F.array(F.xxhash64(F.substring("units", F.col("at"), F.lit(2 * width)))))
    share = lambda level, of: F.expr(f"shiftrightunsigned({of << 40}L, {level})")
    long_hits = (
        sized.where(long_line)
        .select("line_id", "units", "n", "level", "lower", share("level", _SLOTS * load).alias("few"), share("lower", _SLOTS * load).alias("many"))
        .select("line_id", "units", "level", "lower", "few", "many", starts.alias("at"))
        .select("line_id", "level", "lower", "few", "many", hashed.alias("h"))
        .where((spot("h") < F.col("many")) & (F.expr(f"h & {_SLOTS - 1}L") < bands))
        # Of both levels, the higher one's few are among the lower one's.
        .select("line_id", "h", F.explode(F.when((F.col("level") > F.col("lower")) & (spot("h") < F.col("few")), F.array("level", "lower")).otherwise(F.array("lower"))).alias("level"))
        .select("line_id", "h", "level", F.expr(f"cast(h & {_SLOTS - 1}L as int)").alias("band"))
    )
    short_hits = (
        sized.where(~long_line)
        .select("line_id", "units", "n", F.explode(F.array_distinct(F.array("level", "lower"))).alias("level"))
        .select("line_id", "units", "n", "level", (share("level", load) * F.when(F.col("level") < 5, 0.75).otherwise(1.0)).cast("long").alias("few"))
        .select("line_id", "units", "level", "few", starts.alias("at"))
        .select("line_id", "level", "few", hashed.alias("h"))
        .select("line_id", "level", "few", "h", F.explode(F.array(*[F.lit(k) for k in range(bands)])).alias("band"))
        .where(spot("xxhash64(h, band)") < F.col("few"))
        .select("line_id", "h", "level", "band")
    )
    bits = [F.expr(f"bit_or(shiftleft(1L, cast(shiftrightunsigned(h, {k}) & 63L as int)))").alias(f"b{k}") for k in (4, 10, 16)]

    def keyed(hits: DataFrame) -> DataFrame:
        least = F.when(F.col("level") < 4, 1).when(F.col("level") < 5, 2).otherwise(3)
        found = hits.groupBy("line_id", "level", "band").agg(F.min("h").alias("low"), *bits).where(F.bit_count("b4") >= least)
        return found.select("line_id", F.xxhash64("level", "band", "low", "b4", "b10", "b16").alias("bucket"))

    return keyed(long_hits).unionByName(keyed(short_hits))


def removed_lines(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.8, width: int = 5, bands: int = 10, load: int = 4
) -> DataFrame:
    """(doc_id, content, line_no): the places of lines that go, one line of each component staying where it comes first.

    Lines are compared as :func:`clean_line` leaves them, whatever their length; equal ones are one line. Two lines
    are linked when they share a band key of :func:`bands_of` and the exact Jaccard similarity of the sets of all
    their runs of ``width`` characters is ``threshold`` or more. Components of the links keep the line whose place
    is smallest. Lines without a word never go. Null and empty texts have no lines; null doc_ids come last; rows
    that repeat both doc_id and text are one document, rows that repeat only the doc_id are different ones. An
    empty table gives an empty result. Long texts are read as lines, never cut.
    """
    spark = docs.sparkSession
    lines = cut(_places_and_lines(docs, id_col, text_col), "lines", compression="zstd")
    once = lines.groupBy("line_id").agg(F.min(_place()).alias("first"), F.count(F.lit(1)).alias("places"), F.first("line").alias("line"))
    distinct = cut_bucketed(once, "line_id", "distinct-lines")
    places = cut(lines.select("doc_id", "content", "line_no", "line_id"), "line-places")
    discard(lines)
    release(spark)
    # Band keys are dealt out once: most of them stand alone, and end in the window's filter.
    bucket = Window.partitionBy("bucket")
    banded = bands_of(distinct.select("line_id", "line"), width, bands, load)
    banded = banded.withColumn("lo", F.min("line_id").over(bucket)).withColumn("hi", F.max("line_id").over(bucket))
    buckets = cut(banded.where("lo <> hi").select("bucket", F.col("line_id").alias("set_id")), "line-buckets")
    release(spark)
    needed = buckets.select(F.col("set_id").alias("line_id")).distinct()
    texts = distinct.join(needed, "line_id", "left_semi").select(F.col("line_id").alias("set_id"), F.col("line").alias("item"))
    items = cut_bucketed(texts, "set_id", "line-texts")
    release(spark)
    classes = similar_sets.classes(buckets, items, threshold, lambda line: char_shingles(line, width))
    discard(buckets)
    discard(items)
    own = distinct.select("line_id", "first", "places").join(classes.select(F.col("set_id").alias("line_id"), F.col("component_id").alias("class")), "line_id", "left")
    release(spark)
    several = cut(own.where("places > 1 or class is not null").select("line_id", "first", F.coalesce("class", "line_id").alias("class")), "line-classes")
    discard(distinct)
    stays = several.groupBy("class").agg(F.min("first").alias("stay"))
    stays = cut(several.join(stays, "class").select("line_id", "stay"), "line-stays")
    discard(several)
    return places.join(stays, "line_id").where(_place() != F.col("stay")).select("doc_id", "content", "line_no")


def _gone(docs: DataFrame, id_col: str, text_col: str, params: dict) -> DataFrame:
    """One row per document (doc_id, text) with the sorted numbers of its lines that go."""
    gone = removed_lines(docs, id_col, text_col, **params).groupBy("doc_id", "content").agg(F.sort_array(F.collect_set("line_no")).alias("removed"))
    return cut(gone.select(F.struct(F.col("doc_id"), F.col("content"), F.col("removed")).alias("gone")), "removed-lines")


def _with_gone(docs: DataFrame, gone: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Two columns, the row of ``docs`` and the row of ``gone`` for it, if any: no name of docs can clash."""
    own = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"))
    text = F.coalesce(F.col(f"row.`{text_col}`").cast("string"), F.lit(""))
    same = F.col(f"row.`{id_col}`").cast("long").eqNullSafe(F.col("gone.doc_id")) & (F.xxhash64(text) == F.col("gone.content"))
    return own.join(gone, same, "left")


def decisions(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **params) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_lines, n_removed and the sorted line numbers that go (from 0)."""
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    counted = slim.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("content"), F.size(F.split(F.coalesce("text", F.lit("")), "\n")).cast("long").alias("n_lines"))
    gone = _gone(docs, id_col, text_col, params)
    same = F.col("doc_id").eqNullSafe(F.col("gone.doc_id")) & (F.col("content") == F.col("gone.content"))
    removed = F.coalesce(F.col("gone.removed"), F.array().cast("array<int>"))
    return counted.join(gone, same, "left").select("doc_id", "n_lines", F.size(removed).cast("long").alias("n_removed"), removed.alias("removed"))


def drop_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **params) -> DataFrame:
    """``docs`` with its text rebuilt without the lines that go; every row and column stays, a null text stays null."""
    both = _with_gone(docs, _gone(docs, id_col, text_col, params), id_col, text_col)
    text = F.col(f"row.`{text_col}`")
    rest = F.array_join(F.filter(F.split(text, "\n"), lambda x, i: ~F.array_contains(F.col("gone.removed"), i)), "\n")
    text = F.when(F.col("gone").isNull(), text).otherwise(rest)
    return both.select(*[(text if c == text_col else F.col(f"row.`{c}`")).alias(c) for c in docs.columns])
