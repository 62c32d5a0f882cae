"""Prediction by partial matching over bytes: a pretrained context trie with escapes and symbol exclusion.

The trie is gathered from the whole training part by one aggregation of (context, symbol) counts and is never
held whole: a symbol's probability depends on the five symbols before it only, so each code of context and symbol
that occurs is scored once, in the part of the trie that its two nearest symbols lead to. Scores of frequent codes go to
every worker, those of all others are joined with the documents they occur in.
"""

from __future__ import annotations

import ctypes
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import cut, discard, ship, shuffle_width

ORDER = 5
_END = 10  # a line feed: never inside normalised text
_SYMBOLS = 252  # bytes without the six white-space ones, a space, the end
_GROUP_BYTES = 1 << 20
_MERGE_AT = 1 << 20
_RANDOM = np.random.default_rng(20240229)
_BYTE_VALUE = _RANDOM.integers(1, 1 << 63, 256, dtype=np.uint64)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_BASE_INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_powers: dict[str, np.ndarray] = {}


def give_back() -> None:
    """Return freed memory to the system: a worker stays for later tasks, and would keep what its largest one needed."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # a C library without it
        pass


def normalised(text: str | None) -> bytes:
    """A-Z in lower case, words joined by single spaces."""
    return b" ".join((text or "").encode().lower().split())


def _power(base: np.uint64, name: str, n: int) -> np.ndarray:
    have = _powers.get(name)
    if have is None or len(have) < n:
        steps = np.full(max(n, 1 << 16), base, dtype=np.uint64)
        steps[0] = 1
        with np.errstate(over="ignore"):
            have = np.multiply.accumulate(steps)
        if len(have) <= 4 * _GROUP_BYTES:
            _powers[name] = have
    return have[:n]


def _finish(h: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        h = (h ^ (h >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
        h = (h ^ (h >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> np.uint64(33))


def word_hashes(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words of normalised texts, each ended by a line feed, and where each word ends.

    An end is a word of its own: the hash of nothing, at the line feed.
    """
    with np.errstate(over="ignore"):
        values = np.cumsum(_BYTE_VALUE[data] * _power(_BASE, "up", len(data)), dtype=np.uint64)
    sums = np.concatenate((np.zeros(1, np.uint64), values))
    gap = (data == 32) | (data == _END)
    ends = np.flatnonzero(gap)
    starts = np.concatenate(([0], ends[:-1] + 1)) if len(ends) else ends
    full = ends > starts
    a, b = starts[full], ends[full]
    with np.errstate(over="ignore"):
        h = _finish((sums[b] - sums[a]) * _power(_BASE_INVERSE, "down", len(data) + 1)[a] + (b - a).astype(np.uint64))
    stops = np.flatnonzero(data == _END)
    hashes = np.concatenate((h, np.zeros(len(stops), np.uint64)))
    places = np.concatenate((b, stops))
    order = np.argsort(places, kind="stable")
    return hashes[order], places[order]


def gram_codes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The (context, symbol) code at each symbol of each text, its end included, and how many codes each text has.

    A code holds the symbol in its low byte and ORDER earlier symbols above it, nearest first; before a text
    stand ends.
    """
    pad = bytes([_END]) * ORDER
    data = np.frombuffer(b"".join(pad + t + b"\n" for t in texts), dtype=np.uint8)
    sizes = np.array([len(t) + 1 for t in texts])
    codes = data[ORDER:].astype(np.uint64)
    for k in range(1, ORDER + 1):
        codes |= data[ORDER - k : len(data) - k].astype(np.uint64) << np.uint64(8 * k)
    # Codes of padding places lie between texts.
    keep = np.ones(len(codes), dtype=bool)
    after = np.cumsum(sizes + ORDER)[:-1] - ORDER
    for k in range(ORDER):
        keep[after + k] = False
    return codes[keep], sizes


def _merged(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    if not parts:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    keys = np.concatenate([k for k, _ in parts])
    n = np.concatenate([c for _, c in parts])
    order = np.argsort(keys, kind="stable")
    keys, n = keys[order], n[order]
    first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1]))) if len(keys) else np.zeros(0, np.int64)
    return keys[first], np.add.reduceat(n, first) if len(first) else n


class _Tally:
    """Counts of 64-bit keys, merged whenever many have come together; emptied when that doesn't make them few."""

    def __init__(self):
        self.parts: list[tuple[np.ndarray, np.ndarray]] = []
        self.rows = 0

    def add(self, keys: np.ndarray):
        k, n = np.unique(keys, return_counts=True)
        self.parts.append((k, n))
        self.rows += len(k)
        if self.rows > _MERGE_AT:
            self.parts = [_merged(self.parts)]
            self.rows = len(self.parts[0][0])
            if self.rows > _MERGE_AT // 2:
                yield from self.drain()

    def drain(self):
        keys, n = _merged(self.parts)
        self.parts, self.rows = [], 0
        for at in range(0, len(keys), 100_000):
            yield keys[at : at + 100_000], n[at : at + 100_000]


def _text_groups(column) -> list:
    group, size = [], 0
    for at in range(0, len(column), 100):
        for i, t in enumerate(column.slice(at, 100).to_pylist(), at):
            group.append((i, normalised(t)))
            size += len(group[-1][1])
            if size >= _GROUP_BYTES:
                yield group
                group, size = [], 0
    if group:
        yield group


def _tallies(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The rows of :func:`gather` with keys that repeat."""
    ship(docs.sparkSession)

    def run(batches):
        words, grams = _Tally(), _Tally()

        def rows(kind, found):
            for keys, n in found:
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(keys), kind, np.int32)), pa.array(keys.view(np.int64)), pa.array(n.astype(np.int64))], names=["kind", "key", "n"]
                )

        for batch in batches:
            for group in _text_groups(batch.column(0)):
                texts = [t for _, t in group]
                yield from rows(0, words.add(word_hashes(np.frombuffer(b"".join(t + b"\n" for t in texts), dtype=np.uint8))[0]))
                yield from rows(1, grams.add(gram_codes(texts)[0]))
            give_back()
        yield from rows(0, words.drain())
        yield from rows(1, grams.drain())
        del words, grams
        give_back()

    return docs.select(F.col(text_col).alias("text")).mapInArrow(run, "kind int, key long, n long")


def gather(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(kind, key, n): counts of words (kind 0, by hash) and of trie nodes of the highest order (kind 1)."""
    return _tallies(docs, text_col).groupBy("kind", "key").agg(F.sum("n").alias("n"))


def _least_count(counts: DataFrame, name: str, limit: int) -> int:
    """The smallest count, of steps of a sixteenth of an octave, that ``limit`` rows at most reach."""
    # A thousand steps at most, whatever the counts are.
    step = F.ceil(16 * F.log2(F.col(name).cast("double")) - 1e-9).cast("int")
    kept = 0
    for r in sorted(counts.groupBy(step.alias("step")).agg(F.count(F.lit(1)).alias("rows")).collect(), key=lambda r: -r.step):
        kept += r.rows
        if kept > limit:
            return int(2.0 ** (r.step / 16) + 1e-6) + 1
    return 1


class _Lookup:
    """An open-addressed table from 64-bit keys to rows."""

    def __init__(self, keys: np.ndarray):
        self.bits = max(4, int(np.ceil(np.log2(max(1, len(keys)) * 2))))
        self.mask = np.int64((1 << self.bits) - 1)
        self.row = np.full(1 << self.bits, -1, dtype=np.int32)
        self.keys = keys
        at, left = self._home(keys), np.arange(len(keys), dtype=np.int32)
        while len(left):
            free = self.row[at] < 0
            self.row[at[free]] = left[free]  # of several rows for one place the last stays
            lost = self.row[at] != left
            at, left = (at[lost] + 1) & self.mask, left[lost]

    def _home(self, keys: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return ((keys * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The row of each key, or -1."""
        if not len(self.keys):
            return np.full(len(keys), -1, dtype=np.int32)
        at = self._home(keys)
        out = self.row[at]
        open_ = np.flatnonzero((out >= 0) & (self.keys[out] != keys))
        while len(open_):
            at[open_] = (at[open_] + 1) & self.mask
            out[open_] = self.row[at[open_]]
            again = (out[open_] >= 0) & (self.keys[out[open_]] != keys[open_])
            open_ = open_[again]
        return out


@dataclass
class Trie:
    """Log probabilities of a pretrained byte-context trie, escape method C, full exclusion.

    ``nodes[j]`` finds (context of j symbols, symbol), ``contexts[j]`` finds contexts; natural logs.
    """

    nodes: list[_Lookup]
    node_log: list[np.ndarray]  # log count
    node_top: list[np.ndarray]  # log probability where the context is the longest known
    contexts: list[_Lookup]
    top_escape: list[np.ndarray]  # escape from a longest known context
    low_total: list[np.ndarray]  # log denominator one order below, without the context's symbols
    low_escape: list[np.ndarray]  # escape one order below, without them
    last: float  # probability of each symbol unseen in every context

    @classmethod
    def build(cls, counts: list[tuple[np.ndarray, np.ndarray]]) -> Trie:
        """From (codes, counts) by order 0, 1, ...; every node's shorter contexts hold its symbol too."""
        found: dict[str, list] = {k: [] for k in ("nodes", "node_log", "node_top", "contexts", "top_escape", "low_total", "low_escape")}
        previous = None
        for order, (codes, n) in enumerate(counts):
            by = np.argsort(codes)
            codes, n = codes[by].astype(np.uint64), n[by].astype(np.float64)
            contexts, of = np.unique(codes >> np.uint64(8), return_inverse=True)
            total = np.bincount(of, weights=n, minlength=len(contexts))
            distinct = np.bincount(of, minlength=len(contexts)).astype(np.float64)
            found["nodes"].append(_Lookup(codes))
            found["node_log"].append(np.log(n))
            found["node_top"].append(np.log(n) - np.log(total + distinct)[of])
            found["contexts"].append(_Lookup(contexts))
            found["top_escape"].append(np.log(distinct) - np.log(total + distinct))
            if previous is None:
                found["low_total"].append(np.zeros(len(contexts)))
                found["low_escape"].append(np.zeros(len(contexts)))
            else:
                lower_codes, lower_n, lower_nodes, lower_contexts, lower_total, lower_distinct = previous
                shorter = codes & np.uint64((1 << 8 * order) - 1)
                seen_below = np.bincount(of, weights=lower_n[lower_nodes.find(shorter)], minlength=len(contexts))
                below = lower_contexts.find(contexts & np.uint64((1 << 8 * (order - 1)) - 1))
                new = lower_distinct[below] - distinct
                rest = lower_total[below] - seen_below + new
                found["low_total"].append(np.log(np.maximum(rest, 1e-300)))
                found["low_escape"].append(np.where(new > 0, np.log(np.maximum(new, 1e-300)) - np.log(np.maximum(rest, 1e-300)), 0.0))
            previous = (codes, n, found["nodes"][-1], found["contexts"][-1], total, distinct)
        seen = len(counts[0][0])
        return cls(**found, last=1.0 / max(1, _SYMBOLS - seen))

    def log_probabilities(self, codes: np.ndarray) -> np.ndarray:
        """The natural log probability of each symbol after its context."""
        top = len(self.nodes) - 1
        row = self.nodes[top].find(codes)
        out = np.where(row >= 0, self.node_top[top][row] if len(self.node_top[top]) else 0.0, 0.0)
        rest = np.flatnonzero(row < 0)
        # `above` is the row of the context one order up when that one is known; -1 while none is.
        above = self.contexts[top].find(codes[rest] >> np.uint64(8))
        out[rest] += np.where(above >= 0, self.top_escape[top][above] if len(self.top_escape[top]) else 0.0, 0.0)
        for order in range(top - 1, -1, -1):
            if not len(rest):
                break
            mask = np.uint64((1 << 8 * (order + 1)) - 1)
            code = codes[rest] & mask
            row = self.nodes[order].find(code)
            hit, lower = row >= 0, above >= 0
            higher = self.low_total[order + 1]
            with_rest = hit & lower
            out[rest[with_rest]] += self.node_log[order][row[with_rest]] - higher[above[with_rest]]
            alone = hit & ~lower
            out[rest[alone]] += self.node_top[order][row[alone]]
            context = self.contexts[order].find(code >> np.uint64(8))
            escaped = ~hit & lower
            out[rest[escaped]] += self.low_escape[order + 1][above[escaped]]
            first = ~hit & ~lower & (context >= 0)
            out[rest[first]] += self.top_escape[order][context[first]]
            rest, above = rest[~hit], context[~hit]
        out[rest] += np.log(self.last)
        return out


def held_out_part(id_col: str, parts: int = 7, held: int = 2) -> Column:
    """True for documents whose crc32 of the id as text leaves ``held``; null ids are training documents."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % parts == held, F.lit(False))


def train(counts: DataFrame, model_nodes: int) -> tuple[Trie, int]:
    """The trie from gathered counts, order by order: the most frequent nodes, ``model_nodes`` of an order at most.

    An order's least count is the smallest (of steps of a sixteenth of an octave) that keeps its number of nodes within
    the limit; a longer context's is never smaller, so every node's shorter contexts hold its symbol too.
    """
    grams = counts.where("kind = 1")
    total = int(grams.agg(F.sum("n")).first()[0] or 0)
    by_order, least = [], 1
    for order in range(ORDER + 1):
        code = F.col("key").bitwiseAND(F.lit((1 << 8 * (order + 1)) - 1).cast("long"))
        level = cut(grams.groupBy(code.alias("key")).agg(F.sum("n").alias("n")) if order < ORDER else grams.select("key", "n"), "model-order")
        least = max(least, _least_count(level, "n", model_nodes))
        table = level.where(F.col("n") >= least).toArrow()
        by_order.append((table.column("key").to_numpy().view(np.uint64), table.column("n").to_numpy()))
        discard(level)
    return Trie.build(by_order), total


def code_logs(grams: DataFrame) -> DataFrame:
    """(key, log, seen) of codes (key, n, seen) of the highest order: natural log probabilities under the whole trie.

    n is a code's count in training, 0 for one that only other texts have. Codes meet by their two nearest symbols,
    so a task has all counts of contexts of two symbols or more that its codes need, and builds this part of the
    trie; counts after one symbol or none are few and come along.
    """
    ship(grams.sparkSession)
    few = grams.where("n > 0").groupBy(F.expr("key & 65535L").alias("key")).agg(F.sum("n").alias("n")).toArrow()
    pairs = few.column("key").to_numpy().view(np.uint64), few.column("n").to_numpy()
    singles = _merged([(pairs[0] & np.uint64(255), pairs[1])])

    def run(batches):
        tables = [pa.Table.from_batches([b]) for b in batches if b.num_rows]
        if not tables:
            return
        table = pa.concat_tables(tables)
        keys, n = table.column("key").to_numpy().view(np.uint64), table.column("n").to_numpy()
        learned = keys[n > 0], n[n > 0]
        longer = [_merged([(learned[0] & np.uint64((1 << 8 * (order + 1)) - 1), learned[1])]) for order in range(2, ORDER + 1)]
        trie = Trie.build([singles, pairs, *longer])
        for at in range(0, len(keys), 100_000):
            part = table.slice(at, 100_000)
            logs = pa.array(trie.log_probabilities(keys[at : at + 100_000]))
            yield from pa.table({"key": part.column("key"), "log": logs, "seen": part.column("seen")}).combine_chunks().to_batches()
        del table, tables, keys, n, learned, longer, trie, part, logs
        give_back()

    placed = grams.select("key", "n", "seen").repartition(shuffle_width(grams.sparkSession), F.expr("shiftrightunsigned(key, 8) & 65535L"))
    return placed.mapInArrow(run, "key long, log double, seen long")


def _pruned_logs(grams: DataFrame, trie: Trie) -> DataFrame:
    """As :func:`code_logs`, under a pruned trie that every worker holds."""
    shared = grams.sparkSession.sparkContext.broadcast(trie)

    def run(batches):
        for batch in batches:
            logs = shared.value.log_probabilities(batch.column(0).to_numpy().view(np.uint64))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(logs), batch.column(1)], names=["key", "log", "seen"])

    return grams.select("key", "seen").mapInArrow(run, "key long, log double, seen long")


def _listed(text_of: np.ndarray, keys: np.ndarray, n: int) -> list[pa.Array]:
    """The distinct keys of each of ``n`` texts and how often each is there."""
    order = np.lexsort((keys, text_of))
    text_of, keys = text_of[order], keys[order]
    new = np.flatnonzero(np.concatenate(([True], (keys[1:] != keys[:-1]) | (text_of[1:] != text_of[:-1])))) if len(order) else order
    times = np.diff(np.concatenate((new, [len(order)]))).astype(np.int32) if len(order) else np.zeros(0, np.int32)
    offsets = pa.array(np.searchsorted(text_of[new], np.arange(n + 1)).astype(np.int32))
    return [pa.ListArray.from_arrays(offsets, pa.array(keys[new].view(np.int64))), pa.ListArray.from_arrays(offsets, pa.array(times))]


def score(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model_nodes: int | None = None, frequent_words: int = 1 << 21, frequent_codes: int = 1 << 21
) -> DataFrame:
    """One row per row of ``docs``: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    Learns from the documents that :func:`held_out_part` leaves. score is the log10 probability of the text
    (A-Z in lower case, words joined by single spaces, with an end) under the whole trie, or under one of at most
    ``model_nodes`` nodes an order where that is given. base_score is that of its words under counts with one added.
    Counts of words that make up one in ``frequent_words`` of all training tokens (that many at most), and the most
    frequent codes (``frequent_codes`` at most), go to every worker; the others are joined with the documents they occur in.

    Null and empty texts are a lone end. Rows that repeat a doc_id are scored one by one; a null doc_id is a
    training document; other columns are ignored; an empty table gives an empty result, and without training
    documents every byte is as likely as any other.
    """
    spark = docs.sparkSession
    ship(spark)
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), held_out_part(id_col).alias("held_out"))
    learned = _tallies(own.where("not held_out")).select("kind", "key", "n", F.col("n").alias("seen"))
    others = _tallies(own.where("held_out")).where("kind = 1").select("kind", "key", F.lit(0).cast("long").alias("n"), F.col("n").alias("seen"))
    counts = cut(learned.unionByName(others).groupBy("kind", "key").agg(F.sum("n").alias("n"), F.sum("seen").alias("seen")), "model-counts")
    grams = counts.where("kind = 1")
    logs = cut(code_logs(grams) if model_nodes is None else _pruned_logs(grams, train(counts.where("n > 0"), model_nodes)[0]), "code-logs")
    least_seen = _least_count(logs, "seen", frequent_codes)
    codes = logs.where(F.col("seen") >= least_seen).select("key", "log").toArrow()
    words = counts.where("kind = 0")
    tokens, types = words.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
    least = max(1, -(-tokens // frequent_words))
    common = words.where(F.col("n") >= least).select("key", "n").toArrow()
    common_keys, common_n = common.column("key").to_numpy().view(np.uint64), common.column("n").to_numpy()
    shared = spark.sparkContext.broadcast(
        {
            "codes": _Lookup(codes.column("key").to_numpy().view(np.uint64)), "code_log": codes.column("log").to_numpy(),
            "words": _Lookup(common_keys), "log": np.log10(common_n + 1.0),
        }
    )

    def run(batches):
        model = shared.value
        give_back()
        for batch in batches:
            for group in _text_groups(batch.column(1)):
                texts = [t for _, t in group]
                codes, sizes = gram_codes(texts)
                of = np.repeat(np.arange(len(texts)), sizes)
                row = model["codes"].find(codes)
                known = row >= 0
                scores = np.bincount(of[known], weights=model["code_log"][row[known]], minlength=len(texts)).astype(np.float64)
                rare_codes = _listed(of[~known], codes[~known], len(texts))
                data = np.frombuffer(b"".join(t + b"\n" for t in texts), dtype=np.uint8)
                hashes, places = word_hashes(data)
                text_of = np.searchsorted(np.cumsum([len(t) + 1 for t in texts]), places, side="right")
                row = model["words"].find(hashes)
                known = row >= 0
                n = len(texts)
                tokens_in = np.bincount(text_of, minlength=n)
                common_in = np.bincount(text_of[known], minlength=n)
                weights = model["log"][row[known]] if known.any() else np.zeros(0)
                log_in = np.bincount(text_of[known], weights=weights, minlength=n).astype(np.float64)
                rare = _listed(text_of[~known], hashes[~known], n)
                at = pa.array([i for i, _ in group])
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(at), batch.column(2).take(at), pa.array(tokens_in), pa.array(common_in), pa.array(log_in), pa.array(scores), *rare, *rare_codes],
                    names=["doc_id", "held_out", "n_tokens", "n_common", "log_common", "score", "rare", "rare_n", "codes", "codes_n"],
                )
            give_back()

    schema = "doc_id long, held_out boolean, n_tokens long, n_common long, log_common double, score double, rare array<long>, rare_n array<int>, codes array<long>, codes_n array<int>"
    scored = cut(own.select("doc_id", "text", "held_out").mapInArrow(run, schema).withColumn("row_id", F.monotonically_increasing_id()), "model-scores")

    def listed(key: str, times: str) -> DataFrame:
        one = scored.select("row_id", F.explode(F.arrays_zip(key, times)).alias("x"))
        return one.select("row_id", F.col(f"x.{key}").alias("key"), F.col(f"x.{times}").alias("times"))

    uncommon = words.where((F.col("n") < least) & (F.col("n") > 0)).select("key", "n")
    of_words = listed("rare", "rare_n").join(uncommon, "key").select(
        "row_id", F.col("times").alias("n_rare"), (F.col("times") * F.log10(F.col("n") + 1.0)).alias("log_rare"), F.lit(0.0).alias("log_codes")
    )
    of_codes = listed("codes", "codes_n").join(logs.where(F.col("seen") < least_seen).select("key", "log"), "key").select(
        "row_id", F.lit(0).alias("n_rare"), F.lit(0.0).alias("log_rare"), (F.col("times") * F.col("log")).alias("log_codes")
    )
    from_rare = of_words.unionByName(of_codes).groupBy("row_id").agg(*[F.sum(c).alias(c) for c in ("n_rare", "log_rare", "log_codes")])
    each = float(np.log10(tokens + types + 1.0))
    return (
        scored.drop("rare", "rare_n", "codes", "codes_n")
        .join(from_rare, "row_id", "left")
        .select(
            "doc_id",
            "held_out",
            "n_tokens",
            (F.col("n_common") + F.coalesce("n_rare", F.lit(0))).cast("long").alias("n_known"),
            F.lit(int(tokens)).cast("long").alias("train_tokens"),
            (F.col("log_common") + F.coalesce("log_rare", F.lit(0.0)) - each * F.col("n_tokens")).alias("base_score"),
            ((F.col("score") + F.coalesce("log_codes", F.lit(0.0))) / float(np.log(10))).alias("score"),
        )
    )
