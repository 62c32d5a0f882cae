"""Similar documents and lines against brute force on whole shingle sets."""

import random
from itertools import combinations

from pyspark.sql import functions as F

from deltalink.llm import line_dedup, queries, similar_sets, simhash
from deltalink.session import cut


def components(sets, threshold=0.8):
    """The smallest key reachable over pairs of sets with this Jaccard similarity."""
    parent = {i: i for i in sets}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a, b in combinations(sets, 2):
        if len(sets[a] & sets[b]) >= threshold * len(sets[a] | sets[b]):
            x, y = sorted((root(a), root(b)))
            parent[y] = x
    return {i: root(i) for i in sets}


def word_shingles(text):
    words = (text or "").encode().lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def test_pipeline_stage_keeps_one_of_each_similar_class(spark):
    """Pairs of 0.8 to 1, most of which SimHash tells apart by more than two bits, short texts among them."""
    import corpus_pipeline

    rng = random.Random(11)
    vocabulary = ["".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(3000)]
    data = [(0, None), (1, ""), (2, " \t"), (3, "one two"), (4, "One  two")]
    for n in (5, 8, 14, 30, 55, 70, 200, 500) * 4:
        base = [rng.choice(vocabulary) for _ in range(n)]
        for _ in range(4):
            words = list(base)
            for _ in range(rng.randrange(1 + n // 40)):
                words[rng.randrange(n)] = rng.choice(vocabulary)
            words += [rng.choice(vocabulary) for _ in range(rng.randrange(1 + n // 8))]
            data.append((len(data), " ".join(words)))
    table = spark.createDataFrame([(*d, "en", "s", 0) for d in data], "doc_id long, text string, lang string, source string, n_chars long")
    truth = components({i: word_shingles(t) for i, t in data})
    kept = {r.doc_id for r in corpus_pipeline.dedup_documents(spark, table, "").collect()}
    assert kept == {i for i in truth if truth[i] == i}
    assert corpus_pipeline.dedup_documents(spark, table.limit(0), "").count() == 0


def test_links_join_sets_of_one_large_bucket(spark):
    """Sets that are linked to different leaders are compared with each other too."""
    rng = random.Random(4)
    sets = {}
    for _ in range(12):
        now = [rng.getrandbits(40) for _ in range(40)]
        for _ in range(8):  # chains whose ends aren't similar
            sets[rng.getrandbits(40)] = frozenset(now)
            now = now[4:] + [rng.getrandbits(40) for _ in range(4)]
    items = cut(spark.createDataFrame([(i, sorted(s)) for i, s in sets.items()], "set_id long, item array<long>"))
    items = cut(items.withColumn("n", F.size("item")))
    buckets = cut(items.select(F.lit(1).cast("long").alias("bucket"), "set_id"))
    found = dict(similar_sets.classes(buckets, items, 0.8).collect())
    truth = components(sets)
    assert {i: found.get(i, i) for i in sets} == truth and all(list(truth.values()).count(truth[i]) > 1 for i in found)


def test_op6_removes_similar_lines_of_any_length(spark, tmp_path):
    """All runs of five characters, lines without spaces, short lines, CR and tabs, against brute force."""
    rng = random.Random(9)
    syllables = ["ba", "cor", "dun", "el", "fay", "gro", "hal", "in", "jor", "ka", "lem", "mo"]
    lines = ["ok", "Ok\r", "", " \t", "All rights reserved.", "all  rights\treserved.", "漢字" * 9, "漢字" * 9 + "x"]
    for chars in (8, 14, 22, 30, 50, 80, 120, 200) * 5:
        base = ""
        while len(base) < chars:
            base += rng.choice(syllables) + rng.choice(["", " "])
        for _ in range(4):
            at = rng.randrange(len(base))
            edited = rng.choice([base, base + rng.choice("xyz"), base[:at] + "q" + base[at + 1 :], base.replace(" ", "\t", 1) + " \r", base.replace(" ", "")])
            lines.append(edited)
    per = 3
    docs = [(i // per, "\n".join(lines[i : i + per])) for i in range(0, len(lines), per)]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"file://{tmp_path}/documents.parquet")
    clean = {(i // per, i % per): " ".join(t.lower().split()) for i, t in enumerate(lines)}
    sets = {k: {t[i : i + 5] for i in range(max(1, len(t) - 4))} for k, t in clean.items() if t}
    truth = components(sets)
    gone = {k for k in truth if truth[k] != k}
    found = {(r.doc_id, k) for r in queries.op6_line_dedup(spark, f"file://{tmp_path}").collect() for k in r.removed}
    assert found <= gone and len(found) >= 0.98 * len(gone)
    assert {k for k in gone if clean[k] in ("ok", "all rights reserved.")} <= found


def test_no_line_is_lost_with_repeated_and_missing_ids(spark):
    """Places are told apart by the document's text too: what goes has a copy that stays."""
    data = [(1, "A\n1"), (7, "A\nx"), (7, "B\nx"), (None, "B"), (None, "C\nA"), (None, "C\nA"), (2, None), (3, "")]
    table = spark.createDataFrame([(*d, "p", "q") for d in data], "doc_id long, text string, gone string, row string")
    left = line_dedup.drop_lines(table)
    assert left.columns == table.columns and left.count() == len(data)
    texts = [r.text for r in left.collect()]
    lines = [x for t in texts if t for x in t.split("\n")]
    assert sorted(set(lines)) == ["1", "A", "B", "C", "x"]
    assert sorted(x for x in lines if x in "ABx") == ["A", "B", "x"]
    assert texts.count(None) == 1 and lines.count("C") == 2  # equal rows with no id are one document


def test_recall_over_all_pairs_of_the_given_documents(spark, sf):
    """Lines with a similar earlier line by exact Jaccard over all pairs: at least nine tenths go, and no others."""
    import duckdb

    docs = duckdb.sql(f"select doc_id, text from '{sf}/documents.parquet'").fetchall()
    first = {}
    for doc_id, text in sorted(docs):
        for line_no, line in enumerate((text or "").split("\n")):
            t = " ".join(line.lower().split())
            if t:
                first.setdefault(t, (doc_id, line_no))
    lines = sorted(first, key=len)
    sets = [frozenset(t[i : i + 5] for i in range(max(1, len(t) - 4))) for t in lines]
    parent = list(range(len(lines)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, a in enumerate(sets):
        for j in range(i + 1, len(sets)):
            if len(lines[j]) > 3 * len(lines[i]) + 20:
                break
            if 0.8 * max(len(a), len(sets[j])) <= min(len(a), len(sets[j])) and len(a & sets[j]) >= 0.8 * len(a | sets[j]):
                parent[root(i)] = root(j)
    groups = {}
    for i, t in enumerate(lines):
        groups.setdefault(root(i), []).append(first[t])
    gone = {p for g in groups.values() for p in g if p != min(g)}
    found = {(r.doc_id, r.line_no) for r in line_dedup.removed_lines(spark.read.parquet(f"{sf}/documents.parquet")).collect()}
    found &= set(first.values())
    assert gone and len(found & gone) >= 0.9 * len(gone) and len(found - gone) <= 0.02 * len(gone)


def test_unrelated_sets_of_a_bucket_never_reach_the_exact_check(spark, monkeypatch):
    """200 sets with a tenth of their elements in common share a bucket: marks part them before any item is read."""
    rng = random.Random(5)
    common = [rng.getrandbits(63) for _ in range(10)]
    data = [(i, common + [rng.getrandbits(63) for _ in range(90)]) for i in range(200)]
    data.append((500, data[0][1][:-4] + [1, 2]))
    items = cut(spark.createDataFrame(data, "set_id long, item array<long>").withColumn("n", F.size("item")))
    seen, similar = [], similar_sets.similar

    def counted(pairs, *rest):
        seen.append(pairs.count())
        return similar(pairs, *rest)

    monkeypatch.setattr(similar_sets, "similar", counted)
    found = similar_sets.classes(cut(items.select(F.lit(1).cast("long").alias("bucket"), "set_id")), items, 0.8)
    assert sorted(map(tuple, found.collect())) == [(0, 0), (500, 0)]
    assert sum(seen) == 1


def test_pipeline_stage_finds_candidates_by_fingerprints(spark):
    """With bands that only equal sets share, texts whose fingerprints are near and whose sets are similar are still one class."""
    rng = random.Random(3)
    words = ["".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(600)]
    data = [(0, " ".join(words)), (1, " ".join(words[:-1] + ["other"])), (2, " ".join(reversed(words)))]
    table = spark.createDataFrame(data, "doc_id long, text string")
    fps = [simhash.fingerprint_of(t, 5) for _, t in data]
    assert 0 < (fps[0] ^ fps[1]).bit_count() <= 2
    assert fps == [simhash.fingerprint_of_hashes(simhash.shingle_hashes(t, 5)) for _, t in data]
    assert sorted(map(tuple, simhash.similar_classes(table, bands=2, rows=600).collect())) == [(0, 0), (1, 0), (2, 2)]


def test_near_copies_a_little_under_the_threshold_end_in_the_join(spark, monkeypatch):
    """120 copies of one set, of which most pairs just miss the threshold: few pairs reach the exact check, and no link is lost."""
    rng = random.Random(11)
    base = [rng.getrandbits(63) for _ in range(150)]
    sets = {}
    for i in range(120):
        gone = set(rng.sample(range(150), rng.choice([7, 12, 12, 13, 13])))
        sets[i] = {e for k, e in enumerate(base) if k not in gone} | {rng.getrandbits(63) for _ in gone}
    items = cut(spark.createDataFrame([(i, sorted(s)) for i, s in sets.items()], "set_id long, item array<long>"))
    seen, similar = [], similar_sets.similar

    def counted(pairs, *rest):
        seen.append(pairs.count())
        return similar(pairs, *rest)

    monkeypatch.setattr(similar_sets, "similar", counted)
    found = dict(map(tuple, similar_sets.classes(cut(items.select(F.lit(1).cast("long").alias("bucket"), "set_id")), items, 0.8).collect()))
    want = components(sets)
    assert len(set(want.values())) > 1 and {i: found.get(i, i) for i in sets} == want
    assert sum(seen) < 1200, seen
