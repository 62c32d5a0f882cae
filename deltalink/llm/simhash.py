"""SimHash near-duplicates: 64-bit fingerprints linked within a small Hamming radius by tiled exact comparison.

A tile holds the distinct fingerprints that agree in the population counts of their words. Fingerprints
within radius r differ by at most r in the summed absolute difference of these counts, so all other tile
pairs are skipped without loss. Kept tile pairs are compared block by block with numpy exclusive-or and bit
counts, and each task hands on a spanning forest of its links only.
"""

from __future__ import annotations

from itertools import product

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import connected, star_forest
from ..session import cut, ship
from . import similar_sets

_BLOCK = 1024  # rows of a comparison block
_COUNT_CHUNK = 65536  # shingles whose bits are counted at a time
_TEXT_GROUP = 1 << 22


def fingerprint_of(text: str | None, shingle: int = 3, seed: int = 42) -> int:
    """The 64-bit SimHash of a text; null, empty and blank texts have fingerprint zero."""
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    n = max(1, len(words) - shingle + 1)
    digest = xxhash.xxh64_intdigest
    ones = np.zeros(64, dtype=np.int64)
    for at in range(0, n, _COUNT_CHUNK):
        hashes = np.array(
            [digest(b" ".join(words[i : i + shingle]), seed) for i in range(at, min(n, at + _COUNT_CHUNK))], dtype="<u8"
        )
        ones += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    bits = (2 * ones > n).astype(np.uint8)
    return int(np.packbits(bits, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, seed: int = 42) -> DataFrame:
    """(doc_id, fp): fp as a signed 64-bit integer."""
    ship(docs.sparkSession)

    def run(batches):
        for batch in batches:
            fps = np.fromiter(
                (fingerprint_of(t.as_py(), shingle, seed) for t in batch.column(1)), dtype=np.uint64, count=batch.num_rows
            )
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, "doc_id long, fp long")


def word_count_for(n: int) -> int:
    """How many words the population counts are taken of: finer tiles for more fingerprints, all exact."""
    return 4 if n < 20_000_000 else 8 if n < 20_000_000_000 else 16


def _steps(words: int, radius: int) -> list[tuple[int, ...]]:
    """Half of the non-zero tile offsets within the radius, and zero: each tile pair once."""
    found = [s for s in _bounded(words, radius) if s >= tuple([0] * words)]
    return sorted(found)


def _bounded(words: int, radius: int):
    if words == 1:
        return [(k,) for k in range(-radius, radius + 1)]
    return [(k, *rest) for k in range(-radius, radius + 1) for rest in _bounded(words - 1, radius - abs(k))]


def _tile_of(fp, words: int, step: tuple[int, ...] | None = None):
    """The packed population counts (seven bits each) of the words of ``fp``, shifted by ``step``."""
    width = 64 // words
    out = F.lit(0).cast("long")
    for k in range(words):
        part = F.shiftrightunsigned(fp, k * width)
        if width < 64:
            part = part.bitwiseAND(F.lit((1 << width) - 1).cast("long"))
        count = F.bit_count(part).cast("long") + F.lit(1 + (step[k] if step else 0)).cast("long")
        out = out.bitwiseOR(F.shiftleft(count, 8 * k if words <= 8 else 4 * k))
    return out


def _forest(links_a: np.ndarray, links_b: np.ndarray, parent: dict) -> list[tuple[int, int]]:
    out = []

    def root(x):
        while parent.get(x, x) != x:
            parent[x] = parent.get(parent[x], parent[x])
            x = parent[x]
        return x

    for a, b in zip(links_a.tolist(), links_b.tolist()):
        ra, rb = root(a), root(b)
        if ra != rb:
            parent[max(ra, rb)] = min(ra, rb)
            out.append((max(a, b), min(a, b)))
    return out


def _compare(home: np.ndarray, other: np.ndarray, radius: int, parent: dict) -> list[tuple[int, int]]:
    out = []
    for i in range(0, len(home), _BLOCK):
        a = home[i : i + _BLOCK]
        for j in range(0, len(other), _BLOCK):
            b = other[j : j + _BLOCK]
            hit = np.bitwise_count(a[:, None] ^ b[None, :]) <= radius
            x, y = np.nonzero(hit)
            if len(x):
                va, vb = a[x].view(np.int64), b[y].view(np.int64)
                differ = va != vb
                out += _forest(va[differ], vb[differ], parent)
    return out


def links(fps: DataFrame, radius: int = 2, words: int | None = None, tile_rows: int = 32768) -> DataFrame:
    """(src, dst): links between distinct fingerprints that connect the same classes as all links do.

    ``fps`` has one column fp of distinct values, already written to the shared folder. The home rows of a tile of
    over ``tile_rows`` fingerprints are cut into slices; each slice gets all visitors from the neighbour tiles, whose
    number is that of those tiles' rows. The list of such tiles has at most rows / tile_rows entries.
    """
    spark = fps.sparkSession
    ship(spark)
    n = fps.count()
    words = words or word_count_for(n)
    steps = _steps(words, radius)
    home = fps.select("fp", _tile_of(F.col("fp"), words).alias("tile"))
    large = home.groupBy("tile").count().where(F.col("count") > tile_rows).select(
        "tile", F.ceil(F.col("count") / tile_rows).cast("int").alias("slices")
    )
    large = cut(large, "large-tiles")
    if large.isEmpty():
        with_slices = lambda df: df.withColumn("slices", F.lit(1))
    elif n // tile_rows <= 500_000:
        with_slices = lambda df: df.join(F.broadcast(large), "tile", "left").fillna({"slices": 1})
    else:
        with_slices = lambda df: df.join(large, "tile", "left").fillna({"slices": 1})
    homes = with_slices(home).select(
        "tile", F.pmod(F.xxhash64("fp"), F.col("slices")).cast("int").alias("slice"), F.lit(True).alias("home"), "fp"
    )
    visits = fps.select("fp", F.explode(F.array(*[_tile_of(F.col("fp"), words, s) for s in steps])).alias("tile"))
    visits = with_slices(visits).select(
        "tile", F.explode(F.sequence(F.lit(0), F.col("slices") - 1)).alias("slice"), F.lit(False).alias("home"), "fp"
    )

    def tile_links(table: pa.Table) -> pa.Table:
        at_home = table.column("home").to_numpy()
        fp = table.column("fp").to_numpy().view(np.uint64)
        found = _compare(fp[at_home], fp[~at_home], radius, {}) if at_home.any() else []
        arr = np.array(found, dtype=np.int64).reshape(-1, 2)
        return pa.table({"src": pa.array(arr[:, 0]), "dst": pa.array(arr[:, 1])})

    return homes.unionByName(visits).groupBy("tile", "slice").applyInArrow(tile_links, "src long, dst long")


def near_classes(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, radius: int = 2, seed: int = 42, words: int | None = None
) -> DataFrame:
    """One row per row of ``docs``: doc_id, fingerprint (16 hex digits), component_id (smallest doc_id reachable).

    Documents with equal fingerprints are collapsed before anything is compared, so groups of copies of any
    size cost one fingerprint. Null, empty and blank texts have fingerprint zero and link like any other.
    Null doc_ids keep their row; a class of only such rows has a null component_id. Repeated rows are
    repeated in the result, extra columns are ignored, and an empty table gives an empty result.
    """
    own = cut(fingerprints(docs, id_col, text_col, shingle, seed), "fingerprints")
    lowest = cut(own.groupBy("fp").agg(F.min("doc_id").alias("lowest")), "distinct-fingerprints")
    edges = cut(links(lowest.select("fp"), radius, words), "fingerprint-links")
    forest = star_forest(edges)
    placed = lowest.join(forest.select(F.col("u").alias("fp"), F.col("v").alias("root")), "fp", "left").select(
        "fp", "lowest", F.coalesce("root", "fp").alias("root")
    )
    classes = placed.groupBy("root").agg(F.min("lowest").alias("component_id"))
    by_fp = cut(placed.join(classes, "root").select("fp", "component_id"), "fingerprint-classes")
    return own.join(by_fp, "fp").select(
        "doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )


def _staying(docs: DataFrame, classes: DataFrame, id_col: str) -> DataFrame:
    """The rows that name their class; a row is one struct in the join, so no name of its columns can clash."""
    stay = classes.where("doc_id = component_id").select(F.struct("doc_id").alias("stay")).distinct()
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"))
    return rows.join(stay, F.col(f"row.`{id_col}`").cast("long") == F.col("stay.doc_id"), "left_semi").select(*[F.col(f"row.`{c}`").alias(c) for c in docs.columns])


def keep_one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **params) -> DataFrame:
    """The rows of ``docs`` whose doc_id is the smallest of its class; rows with a null doc_id go with theirs."""
    return _staying(docs, near_classes(docs, id_col, text_col, **params), id_col)


def shingle_hashes(text: str | None, shingle: int, seed: int = 42) -> np.ndarray:
    """The hashes, repeats included, of the word shingles of a text; a text without words has the empty shingle."""
    words = (text or "").encode().lower().split()
    n = max(1, len(words) - shingle + 1)
    return np.fromiter((xxhash.xxh64_intdigest(b" ".join(words[i : i + shingle]), seed) for i in range(n)), dtype="<u8", count=n)


def fingerprint_of_hashes(hashes: np.ndarray) -> int:
    """The SimHash of shingle hashes."""
    ones = np.zeros(64, dtype=np.int64)
    for at in range(0, len(hashes), _COUNT_CHUNK):
        part = np.ascontiguousarray(hashes[at : at + _COUNT_CHUNK])
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits((2 * ones > len(hashes)).astype(np.uint8), bitorder="little").view("<u8")[0])


def shingle_set(text: str | None, shingle: int, seed: int = 42) -> np.ndarray:
    """The distinct hashes, sorted, of the word shingles of a text; a text without words has the empty shingle."""
    return np.unique(shingle_hashes(text, shingle, seed))


def candidate_keys(hashes: np.ndarray, threshold: float, bands: int, rows: int, few: int = 48) -> list[int]:
    """Keys of which two sets of Jaccard similarity ``threshold`` share one: surely where the smaller set has
    ``few`` hashes at most, with the probability of banded MinHash beyond.

    Sets this similar have a hash in common among the first ``n - ceil(threshold * n) + 1`` of each. Beyond, a
    band is the first ``rows`` hashes on the ring from the band's place on. Sizes that may meet either kind have both.
    """
    n, out = len(hashes), []
    if n * threshold <= few:
        out += [xxhash.xxh64_intdigest(h.tobytes(), bands) for h in hashes[: n - int(np.ceil(threshold * n - 1e-9)) + 1]]
    if n >= few:
        marks = (np.arange(bands, dtype=np.uint64) * np.uint64((1 << 64) // bands)).astype("<u8")
        rings = hashes[(np.searchsorted(hashes, marks)[:, None] + np.arange(rows)) % n]
        out += [xxhash.xxh64_intdigest(ring.tobytes(), k) for k, ring in enumerate(rings)]
    return out


def similar_classes(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 5, threshold: float = 0.8, bands: int = 24, rows: int = 4, radius: int = 2
) -> DataFrame:
    """One row per row of ``docs``: doc_id and component_id, the smallest doc_id reachable over pairs whose word
    shingles have an exact Jaccard similarity of ``threshold`` or more.

    Candidates are the classes of SimHash fingerprints of the same shingles that :func:`links` connects within
    ``radius`` bits. A similarity of 0.8 also leaves distances that no tile rules out (2 to 11 bits were seen,
    unrelated texts begin near 20), so sets that share one of :func:`candidate_keys` are candidates beside them. An
    exact check on the whole sets follows.
    Texts with equal sets are one set throughout. Nulls, repeats and blank texts are treated as in
    :func:`near_classes`: texts without words are copies of each other.
    """
    ship(docs.sparkSession)

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 1000):
                part = batch.slice(at, 1000)
                hashes = [shingle_hashes(t.as_py(), shingle) for t in part.column(1)]
                fps = np.array([fingerprint_of_hashes(h) for h in hashes], dtype=np.uint64).view(np.int64)
                sets = [np.unique(h) for h in hashes]
                ids = np.array([xxhash.xxh64_intdigest(s.tobytes()) for s in sets], dtype=np.uint64).view(np.int64)
                keys = [np.array(candidate_keys(s, threshold, bands, rows), dtype=np.uint64).view(np.int64) for s in sets]
                lists = [pa.array([x.tolist() for x in keys], pa.list_(pa.int64())), pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids), pa.array(fps), *lists], names=["doc_id", "set_id", "fp", "keys", "item"])

    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    own = cut(own.mapInArrow(run, "doc_id long, set_id long, fp long, keys array<long>, item array<long>"), "shingle-sets")
    edges = cut(links(cut(own.select("fp").distinct(), "set-fingerprints"), radius), "fingerprint-links")
    roots = star_forest(edges).select(F.col("u").alias("fp"), F.col("v").alias("root"))
    near = own.select("set_id", "fp").distinct().join(roots, "fp", "left").select("set_id", F.xxhash64(F.lit("fingerprints"), F.coalesce("root", "fp")).alias("bucket"))
    keyed = own.select("set_id", F.explode("keys").alias("bucket")).unionByName(near).distinct()
    shared = keyed.groupBy("bucket").agg(F.min("set_id").alias("lo"), F.max("set_id").alias("hi")).where("lo <> hi").select("bucket")
    buckets = cut(keyed.join(shared, "bucket", "left_semi").select("bucket", "set_id"), "set-buckets")
    firsts = own.groupBy("set_id").agg(F.min(F.struct(F.col("doc_id").isNull().alias("last"), F.col("doc_id"))).alias("at"))
    needed = cut(firsts.join(buckets.select("set_id").distinct(), "set_id", "left_semi").select("set_id", "at.doc_id"), "needed-sets")
    met = own.select("set_id", "doc_id", "item").join(needed.withColumnRenamed("doc_id", "__id"), "set_id").where(F.col("doc_id").eqNullSafe(F.col("__id")))
    items = cut(met.select("set_id", "item", F.size("item").alias("n")).dropDuplicates(["set_id"]), "set-items")
    forest = similar_sets.classes(buckets.select("bucket", "set_id"), items, threshold)
    placed = cut(firsts.join(forest, "set_id", "left").select("set_id", F.col("at.doc_id").alias("lowest"), F.coalesce("component_id", "set_id").alias("root")), "placed-sets")
    classes = placed.groupBy("root").agg(F.min("lowest").alias("component_id"))
    by_set = cut(placed.join(classes, "root").select("set_id", "component_id"), "set-classes")
    return own.select("doc_id", "set_id").join(by_set, "set_id").select("doc_id", "component_id")


def keep_one_of_similar(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **params) -> DataFrame:
    """The rows of ``docs`` whose doc_id is the smallest of its class of similar texts; null doc_ids as in :func:`keep_one_of_each`."""
    return _staying(docs, similar_classes(docs, id_col, text_col, **params), id_col)
