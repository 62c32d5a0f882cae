"""Language identification by fusing text, declared language, address suffix and host evidence in Bayes' rule."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import cut, ship

_SLOTS = 1 << 16
_GROUP_BYTES = 1 << 22
# Letters keep their case-folded byte, other ASCII is a space; bytes of longer UTF-8 sequences stay.
_CLASS = np.array([b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or b >= 128 else 32 for b in range(256)], dtype=np.uint32)


def _slots(data: np.ndarray) -> np.ndarray:
    """The slot of the byte trigram that ends at each place; the first two places have no trigram."""
    c = _CLASS[data]
    mixed = (c[:-2] * np.uint32(0x9E3779B1)) ^ (c[1:-1] * np.uint32(0x85EBCA77)) ^ (c[2:] * np.uint32(0xC2B2AE3D))
    return (mixed ^ (mixed >> np.uint32(15))) & np.uint32(_SLOTS - 1)


@dataclass
class TextModel:
    """log P(trigram | language) in a fixed number of slots."""

    languages: list[str]
    table: np.ndarray  # slots x languages

    def log_likelihoods(self, texts: list[str | None]) -> np.ndarray:
        """One row per text: summed log likelihoods by language, and the number of trigrams with a letter last."""
        out = np.zeros((len(texts), len(self.languages) + 1))
        group, size = [], 0
        for i, t in enumerate(texts):
            group.append((i, b" " + (t or "").encode() + b" "))
            size += len(group[-1][1])
            if size >= _GROUP_BYTES:
                self._score(group, out)
                group, size = [], 0
        self._score(group, out)
        return out

    def _score(self, group, out) -> None:
        if not group:
            return
        data = np.frombuffer(b"".join(b for _, b in group), dtype=np.uint8)
        ends = np.cumsum([len(b) for _, b in group])
        if len(data) < 3:
            return
        slots = _slots(data)
        letter = np.concatenate(([0, 0], (_CLASS[data[2:]] != 32) & (_CLASS[data[1:-1]] != 32)))
        starts = ends - np.array([len(b) for _, b in group])
        letter[starts] = 0
        at = np.concatenate(([0], np.cumsum(letter)))
        which = np.array([i for i, _ in group])
        out[which, -1] = at[ends] - at[starts]
        for k in range(len(self.languages)):
            value = np.concatenate(([0.0, 0.0], self.table[slots, k])) * letter
            sums = np.concatenate(([0.0], np.cumsum(value, dtype=np.float64)))
            out[which, k] = sums[ends] - sums[starts]


def fit(
    docs: DataFrame, label_col: str, text_col: str = "text", id_col: str = "doc_id", fit_rows: int = 4000, smoothing: float = 0.5
) -> TextModel:
    """The text model from a bounded sample of labelled rows: about ``fit_rows`` whole texts, counted one at a time.

    The sample is the labelled rows whose hashed id falls under a threshold, so it is the same whatever the
    partitioning. Only fitting uses a sample; identification reads whole texts.
    """
    labelled = docs.where(F.col(label_col).isNotNull() & F.col(text_col).isNotNull())
    n = labelled.count()
    share = min(1.0, fit_rows / max(1, n))
    key = F.pmod(F.xxhash64(F.col(id_col)), F.lit(1 << 30))
    rows = (
        labelled.where(key < int(share * (1 << 30)) if share < 1 else F.lit(True))
        .select(F.col(label_col).cast("string").alias("label"), F.col(text_col).cast("string").alias("text"))
        .toLocalIterator()
    )
    counts: dict[str, np.ndarray] = {}
    for row in rows:
        data = np.frombuffer(b" " + row.text.encode() + b" ", dtype=np.uint8)
        if len(data) >= 3:
            keep = (_CLASS[data[2:]] != 32) & (_CLASS[data[1:-1]] != 32)
            counts.setdefault(row.label, np.zeros(_SLOTS))
            counts[row.label] += np.bincount(_slots(data)[keep], minlength=_SLOTS)
    languages = sorted(counts) or ["und"]
    table = np.zeros((_SLOTS, len(languages)), dtype=np.float32)
    for k, language in enumerate(languages):
        c = counts.get(language, np.zeros(_SLOTS)) + smoothing
        table[:, k] = np.log(c / c.sum())
    return TextModel(languages, table)


def html_language(html: Column) -> Column:
    """The primary subtag of the declared language of a page's markup; null without one."""
    found = F.lower(F.regexp_extract(html, r"""(?i)<html[^>]*?\blang\s*=\s*["']?([a-zA-Z]{2,3})""", 1))
    return F.when(found != "", found)


def address_suffix(url: Column) -> Column:
    """The top-level domain of the address, or the language-like first path segment when there is one."""
    path = F.regexp_extract(url, r"^[a-z]+://[^/]+/([a-z]{2})(?:/|$|[?#])", 1)
    top = F.regexp_extract(url, r"^[a-z]+://[^/:?#]*\.([a-z]{2,})(?:[/:?#]|$)", 1)
    return F.when(path != "", F.concat(F.lit("/"), path)).when(top != "", top)


def host_of(url: Column) -> Column:
    found = F.regexp_extract(url, r"^[a-z]+://([^/:?#]+)", 1)
    return F.when(found != "", found)


def _table_of(evidence: Column, kinds: dict[str, dict[str, float]], language: str) -> Column:
    """log P(evidence | language) by evidence value; other and missing values say nothing."""
    out = F.lit(0.0)
    for value, by_language in kinds.items():
        rest = 1.0 - sum(by_language.values())
        p = by_language.get(language, max(rest, 1e-6))
        out = F.when(evidence == value, F.lit(float(np.log(p)))).otherwise(out)
    return out


def agreement(languages: list[str], trust: float, prefix: str = "") -> dict[str, dict[str, float]]:
    """Evidence whose values name a language: right with probability ``trust``, else any other alike."""
    other = (1 - trust) / max(1, len(languages) - 1)
    return {prefix + a: {b: trust if a == b else other for b in languages} for a in languages}


def identify(
    docs: DataFrame,
    model: TextModel,
    id_col: str = "doc_id",
    text_col: str = "text",
    declared: Column | None = None,
    suffix: Column | None = None,
    host: Column | None = None,
    parent: Column | None = None,
    declared_trust: float = 0.9,
    suffix_trust: float = 0.7,
    strength: float = 20.0,
    temper: float = 0.4,
    least_confidence: float = 0.5,
    least_log_likelihood: float = -10.5,
) -> DataFrame:
    """One row per row of ``docs``: doc_id, lang, confidence, kept, and the logs of the four kinds of evidence.

    The posterior of a language is its text likelihood (raised to ``temper``, as trigrams overlap), times the
    likelihood of the declared language and of the address suffix, times the host's prior. Host priors come
    from the text's verdicts by grouped aggregation, the document's own left out, and are smoothed towards the
    parent's, and those towards the whole corpus's, each with the weight of ``strength`` documents. Missing evidence
    says nothing.

    A document is rejected (kept false) when it has no trigram of letters, when its best language is less
    probable than ``least_confidence``, or when its letters are less likely than ``least_log_likelihood`` a
    trigram in every language (near ln of one in all slots: noise). Null and empty texts are rejected with
    language null unless other evidence decides. Repeated rows are judged alike, other columns are ignored,
    and an empty table gives an empty result.
    """
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model)  # slots x languages, whatever the data
    languages = model.languages

    def run(batches):
        m = shared.value
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                part = batch.slice(at, 500)
                scores = m.log_likelihoods(part.column("text").to_pylist())
                offsets = pa.array(np.arange(len(scores) + 1, dtype=np.int32) * (scores.shape[1] - 1))
                lists = pa.ListArray.from_arrays(offsets, pa.array(scores[:, :-1].ravel()))
                yield pa.RecordBatch.from_arrays(
                    [*[part.column(c) for c in ("doc_id", "declared", "suffix", "host", "parent")], lists, pa.array(scores[:, -1].astype(np.int64))],
                    names=["doc_id", "declared", "suffix", "host", "parent", "text_log", "trigrams"],
                )

    def given(c: Column | None, default: str | None = None) -> Column:
        c = F.lit(None) if c is None else c
        return F.coalesce(c.cast("string"), F.lit(default)) if default is not None else c.cast("string")

    scored = cut(
        docs.select(
            F.col(id_col).cast("long").alias("doc_id"), given(declared).alias("declared"), given(suffix).alias("suffix"),
            given(host, "").alias("host"), given(parent, "").alias("parent"), F.col(text_col).cast("string").alias("text"),
        ).mapInArrow(run, "doc_id long, declared string, suffix string, host string, parent string, text_log array<double>, trigrams long"),
        "language-scores",
    )
    top = F.array_max("text_log")
    votes = scored.where("trigrams > 0").select("host", "parent", F.array_position("text_log", top).alias("k"))
    per = [F.sum((F.col("k") == i + 1).cast("long")).alias(f"n{i}") for i in range(len(languages))]
    hosts = cut(votes.groupBy("parent", "host").agg(*per), "host-languages")
    sums = [F.sum(f"n{i}").alias(f"p{i}") for i in range(len(languages))]
    parents = hosts.groupBy("parent").agg(*sums)
    whole = [float(x or 0) for x in parents.agg(*[F.sum(f"p{i}") for i in range(len(languages))]).first()]
    corpus = [(x + 1) / (sum(whole) + len(languages)) for x in whole]

    priors = cut(hosts.join(parents, "parent"), "host-languages-and-parents")
    own = F.when(F.col("trigrams") > 0, F.array_position("text_log", top)).otherwise(0)

    def smoothed(prefix: str, above: list[Column]) -> list[Column]:
        """Counts without the document's own vote, towards the level above."""
        counts = [F.coalesce(F.col(f"{prefix}{i}"), F.lit(0)) - (own == i + 1).cast("int") for i in range(len(languages))]
        n = sum(counts[1:], counts[0])
        return [(c + strength * a) / (n + strength) for c, a in zip(counts, above)]

    prior_log = F.array(*[F.log(p) for p in smoothed("n", smoothed("p", [F.lit(c) for c in corpus]))])
    declared_kinds, suffix_kinds = agreement(languages, declared_trust), agreement(languages, suffix_trust)
    suffix_kinds |= agreement(languages, suffix_trust, "/")
    fallback = F.array(*[F.lit(float(np.log(c))) for c in corpus])
    fused = (
        scored.join(priors, ["parent", "host"], "left")
        .withColumn("prior_log", F.when(F.col("n0").isNull(), fallback).otherwise(prior_log))
        .withColumn("declared_log", F.array(*[_table_of(F.col("declared"), declared_kinds, x) for x in languages]))
        .withColumn("suffix_log", F.array(*[_table_of(F.col("suffix"), suffix_kinds, x) for x in languages]))
        .withColumn(
            "log_sum",
            F.transform("text_log", lambda t, i: temper * t + F.get("prior_log", i) + F.get("declared_log", i) + F.get("suffix_log", i)),
        )
    )
    best = F.array_max("log_sum")
    confidence = 1 / F.aggregate("log_sum", F.lit(0.0), lambda s, x: s + F.exp(x - best))
    evidence = (F.col("trigrams") > 0) | F.col("declared").isin(*languages) | F.col("suffix").isin(*suffix_kinds)
    likely = F.array_max("text_log") >= least_log_likelihood * F.col("trigrams")
    names = F.array(*[F.lit(x) for x in languages])
    return fused.withColumn("confidence", confidence).select(
        "doc_id",
        F.when(evidence, F.get(names, (F.array_position("log_sum", best) - 1).cast("int"))).alias("lang"),
        "confidence",
        ((F.col("trigrams") > 0) & (F.col("confidence") >= least_confidence) & likely).alias("kept"),
        "trigrams", "text_log", "declared_log", "suffix_log", "prior_log",
    )
