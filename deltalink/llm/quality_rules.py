"""Quality rules: repetition and length counts of a text, and line frequency across the documents of a host.

DataFrame functions only. The text is read once, into one narrow row per document.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import cut
from .exact_dedup import WHITESPACE_RUN

SYMBOLS = "#*$%&|<>"
_WHITESPACE = " \t\n\x0b\x0c\r"


def _bind(value: Column, body) -> Column:
    """Evaluate ``value`` once and use it several times in ``body``."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words_of(text: Column) -> Column:
    return F.filter(F.split(F.translate(text, _WHITESPACE, " " * len(_WHITESPACE)), " "), lambda w: w != "")


def _covered(hashes: Column, window: int) -> Column:
    """Words in windows whose hash occurs twice or more: sort (hash, place), mark ties, measure their union."""
    placed = F.array_sort(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

    def marked(s: Column) -> Column:
        ties = F.filter(
            F.sequence(F.lit(1), F.size(s)),
            lambda k: ((k > 1) & (F.get(s, k - 2)["h"] == F.get(s, k - 1)["h"]))
            | ((k < F.size(s)) & (F.get(s, k)["h"] == F.get(s, k - 1)["h"])),
        )
        return F.array_sort(F.transform(ties, lambda k: F.get(s, k - 1)["i"]))

    def union(at: Column) -> Column:
        return F.aggregate(
            F.transform(at, lambda p, k: F.least(F.lit(window), F.coalesce(F.get(at, k + 1) - p, F.lit(window)))),
            F.lit(0),
            lambda total, x: total + x,
        )

    return _bind(_bind(placed, marked), union)


def repeated_words(words: Column, window: int = 5) -> Column:
    """How many words stand in ``window``-word windows that the text holds at least twice, the first included.

    Windows are compared by 64-bit hash within one text. Most texts repeat none, which one pass over a
    hash set settles; only the others are sorted.
    """

    def settle(hashes: Column) -> Column:
        return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), F.lit(0)).otherwise(_covered(hashes, window))

    def hashed(w: Column) -> Column:
        return F.transform(
            F.sequence(F.lit(0), F.size(w) - window), lambda i: F.xxhash64(*[F.get(w, i + k) for k in range(window)])
        )

    return F.when(F.size(words) <= window, F.lit(0)).otherwise(_bind(words, lambda w: _bind(hashed(w), settle))).cast("long")


def text_counts(text: Column) -> dict[str, Column]:
    """n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words; a null text counts as empty."""
    text = F.coalesce(text, F.lit(""))
    lines = F.filter(F.split(text, "\n"), lambda x: F.translate(x, _WHITESPACE, "") != "")
    words = words_of(text)
    return {
        "n_words": F.size(words).cast("long"),
        "word_chars": F.length(F.translate(text, _WHITESPACE, "")).cast("long"),
        "n_symbols": (F.length(text) - F.length(F.translate(text, SYMBOLS, ""))).cast("long"),
        "n_dup_lines": _bind(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"),
        "n_repeat_words": repeated_words(words),
    }


def normalised_lines(text: Column) -> Column:
    """(hash, words) of each distinct line with a word: lower case, white space runs as one space, trimmed."""
    clean = F.transform(F.split(F.lower(F.coalesce(text, F.lit(""))), "\n"), lambda x: F.trim(F.regexp_replace(x, WHITESPACE_RUN, " ")))
    return F.transform(
        F.array_distinct(F.filter(clean, lambda x: x != "")),
        lambda x: F.struct(F.xxhash64(x).alias("line"), F.size(F.split(x, " ")).alias("words")),
    )


def _host(host_col: str, prefix: str = "") -> Column:
    return F.coalesce(F.col(f"{prefix}`{host_col}`").cast("string"), F.lit(""))


def _content(text: Column) -> Column:
    """Tells texts apart; a null text is the empty one."""
    return F.xxhash64(F.coalesce(text, F.lit("")), F.length(F.coalesce(text, F.lit(""))))


def frequent_lines(rows: DataFrame, min_docs: int, max_share: float, max_docs: int) -> DataFrame:
    """(host, line): hashes of the lines above the limits, of ``rows`` (row_id, host, content, lines).

    A line is frequent on its host when at least ``min_docs`` of the host's documents and over ``max_share`` of
    them hold it, or when ``max_docs`` do, whatever their share. Documents are counted by distinct text, so
    copies of a document don't make its lines frequent; counts are combined before the exchange.
    """
    contents = rows.groupBy("host", "content").agg(F.min("row_id").alias("row_id"))
    one_each = rows.select("row_id", "lines").join(contents, "row_id")
    hosts = contents.groupBy("host").agg(F.count(F.lit(1)).alias("host_docs"))
    frequency = one_each.select("host", F.explode("lines.line").alias("line")).groupBy("host", "line").agg(F.count(F.lit(1)).alias("docs"))
    above = (F.col("docs") > max_share * F.col("host_docs")) | (F.col("docs") >= max_docs)
    return frequency.where(F.col("docs") >= min_docs).join(hosts, "host").where(above).select("host", "line")


def judge(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    host_col: str = "source",
    min_docs: int = 5,
    max_share: float = 0.1,
    max_docs: int = 10_000,
    min_words_left: int = 10,
    min_share_left: float = 0.5,
) -> DataFrame:
    """One row per row of ``docs`` with the text counts, base_failed, words left without frequent lines, kept.

    Frequent lines are those of :func:`frequent_lines`. A document is rejected when it holds any and fewer than
    ``min_words_left`` words or less than ``min_share_left`` of its words are left without them.

    Null texts count as empty, null hosts as one host of their own. Repeated rows are judged alike. Very long
    texts are one row all along; extra columns are ignored; an empty table gives an empty result.
    """
    text = F.col(text_col)
    rows = cut(
        docs.select(
            F.col(id_col).cast("long").alias("doc_id"),
            _host(host_col).alias("host"),
            _content(text).alias("content"),
            *[c.alias(k) for k, c in text_counts(text).items()],
            normalised_lines(text).alias("lines"),
        ).withColumn("row_id", F.monotonically_increasing_id()),
        "quality-rows",
    )
    frequent = cut(frequent_lines(rows, min_docs, max_share, max_docs), "frequent-lines")
    lost = (
        rows.select("row_id", "host", F.explode("lines").alias("x"))
        .select("row_id", "host", "x.line", "x.words")
        .join(frequent, ["host", "line"])
        .groupBy("row_id")
        .agg(F.sum("words").alias("lost"))
    )
    line_words = F.aggregate("lines", F.lit(0), lambda n, x: n + x["words"])
    return (
        rows.select("row_id", "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", line_words.alias("all_words"))
        .join(lost, "row_id", "left")
        .withColumn("words_left", F.col("all_words") - F.coalesce("lost", F.lit(0)))
        .withColumn("base_failed", (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words")))
        .withColumn(
            "depleted",
            F.col("lost").isNotNull()
            & ((F.col("words_left") < min_words_left) | (F.col("words_left") < min_share_left * F.col("all_words"))),
        )
        .select(
            "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
            (~F.col("base_failed") & ~F.col("depleted")).alias("kept"), F.col("words_left").cast("long").alias("words_left"),
            F.coalesce("lost", F.lit(0)).cast("long").alias("words_removed"),
        )
    )


def without_frequent_lines(
    docs: DataFrame, text_col: str = "text", host_col: str = "source", min_docs: int = 5, max_share: float = 0.1, max_docs: int = 10_000,
    min_words_left: int = 10, min_share_left: float = 0.5,
) -> DataFrame:
    """The documents with the lines of :func:`frequent_lines` removed, without those that this depletes.

    Every column stays; a document that holds no frequent line is returned as it is, whatever its length.
    """
    text, host = F.col(text_col), _host(host_col)
    rows = docs.select(host.alias("host"), _content(text).alias("content"), normalised_lines(text).alias("lines")).withColumn("row_id", F.monotonically_increasing_id())
    rows = cut(rows, "host-lines")
    frequent = frequent_lines(rows, min_docs, max_share, max_docs)
    held = rows.select("host", "content", F.explode("lines.line").alias("line")).join(frequent, ["host", "line"])
    gone = held.groupBy(F.col("host").alias("gone_host"), "content").agg(F.collect_set("line").alias("lines"))
    gone = gone.select(F.struct(F.col("gone_host").alias("host"), "content", "lines").alias("gone"))
    own = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"))
    text = F.col(f"row.`{text_col}`")
    both = own.join(gone, (_host(host_col, "row.") == F.col("gone.host")) & (_content(text) == F.col("gone.content")), "left")
    clean = lambda x: F.trim(F.regexp_replace(F.lower(x), WHITESPACE_RUN, " "))
    left = F.array_join(F.filter(F.split(text, "\n"), lambda x: ~F.array_contains(F.col("gone.lines"), F.xxhash64(clean(x)))), "\n")
    both = both.withColumn("left", F.when(F.col("gone").isNull(), text).otherwise(left))
    words, all_words = F.size(words_of(F.col("left"))), F.size(words_of(text))
    depleted = F.col("gone").isNotNull() & ((words < min_words_left) | (words < min_share_left * all_words))
    return both.where(~depleted).select(*[(F.col("left") if c == text_col else F.col(f"row.`{c}`")).alias(c) for c in docs.columns])
