"""The training-data operators against brute force on small tables with nulls, repeats, long and empty texts."""

import hashlib
import random
import zlib
from collections import Counter
from itertools import combinations

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from conftest import rows
from deltalink.llm import exact_dedup, language_id, language_model, line_dedup, mixing, packing, quality_rules, simhash, token_files, tokens, warc
from deltalink.session import cut

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, copy string, kept string, row_id string"


def prose(rng, n):
    parts = ["ba", "cor", "dun", "el", "fay", "gro", "hal", "in", "jor", "ka", "lem", "mo"]
    return " ".join("".join(rng.choice(parts) for _ in range(rng.randrange(1, 4))) for _ in range(n))


def small_docs():
    rng = random.Random(5)
    texts = [None, "", " \t\n", "One two", "one  two", "one two", "ÀB é x 漢字", "a\x00b c"]
    base = [prose(rng, 60) for _ in range(12)]
    texts += base + base[:4] + [b.replace(" ", "\t ", 3) for b in base[:3]]
    texts += [" ".join(b.split()[:-1] + ["changed"]) for b in base[:6]]
    texts += ["\n".join([base[0], base[1], "short", base[2]]), "\n".join([base[0], base[0], base[3]]), prose(rng, 6000), " ".join(["spam eggs ham"] * 30)]
    out = [(i, t, "en", ["s0", "s1", None][i % 3], len(t or ""), "x", "y", "z") for i, t in enumerate(texts)]
    return out + [out[9], out[12]]


@pytest.fixture(scope="module")
def docs(spark):
    return cut(spark.createDataFrame(small_docs(), SCHEMA).repartition(3))


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def test_exact_dedup(spark, docs, none):
    def key(t):
        out, gap = [], False
        for ch in t or "":
            if ch in " \t\n\x0b\x0c\r":
                if not gap:
                    out.append(" ")
                gap = True
            else:
                out.append(ch)
                gap = False
        return hashlib.sha256("".join(out).encode()).hexdigest()

    groups = {}
    for r in small_docs():
        groups.setdefault(key(r[1]), []).append(r[0])
    index = exact_dedup.DigestIndex(spark, buckets=2)
    found = [tuple(r) for r in index.absorb(docs).collect()]
    assert Counter((r[0], r[1], r[2], r[4]) for r in found) == Counter((r[0], min(groups[key(r[1])]), len(groups[key(r[1])]), key(r[1])) for r in small_docs())
    kept = [r for r in found if r[3]]
    assert len(kept) == len(groups) and all(r[0] == r[1] for r in kept)
    again = index.absorb(docs.withColumn("doc_id", F.col("doc_id") + 100))
    assert again.where("kept").count() == 0 and again.where("keep_id >= 100").count() == 0
    assert exact_dedup.DigestIndex(spark, buckets=2).absorb(none).count() == 0
    assert exact_dedup.drop_copies(docs).select("doc_id").distinct().count() == len(groups)


def test_exact_dedup_of_a_batch_that_is_run_again(spark, docs):
    index = exact_dedup.DigestIndex(spark, buckets=2)
    first = rows(index.absorb(docs, batch="b1"))
    assert rows(index.absorb(docs.repartition(5), batch="b1"), "doc_id", "keep_id", "text_sha256") == [(r[0], r[1], r[4]) for r in first]
    assert index.absorb(docs.repartition(5), batch="b1").where("kept").count() == sum(r[3] for r in first)
    assert index.absorb(docs, batch="b2").where("kept").count() == 0
    clash = docs.withColumnRenamed("copy", "stay").withColumnRenamed("kept", "digest")
    assert exact_dedup.drop_copies(clash).columns == clash.columns


def brute_fingerprint(text):
    words = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").encode().split()
    grams = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
    hs = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def brute_classes(fps, radius):
    parent = {i: i for i in fps}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a, b in combinations(fps, 2):
        if bin(fps[a] ^ fps[b]).count("1") <= radius:
            x, y = sorted((root(a), root(b)))
            parent[y] = x
    return {i: root(i) for i in fps}


@pytest.mark.parametrize("words", [1, 4])
def test_simhash(docs, none, words):
    fps = {r[0]: brute_fingerprint(r[1]) for r in small_docs()}
    classes = brute_classes(fps, 2)
    found = simhash.near_classes(docs, words=words).collect()
    assert len(found) == len(small_docs())
    assert {(r.doc_id, r.fingerprint, r.component_id) for r in found} == {(i, f"{fps[i]:016x}", classes[i]) for i in fps}
    if words == 1:
        assert simhash.near_classes(none).count() == 0


@pytest.mark.parametrize("tile_rows", [32768, 8])
def test_simhash_tiles_find_every_class(spark, tile_rows):
    rng = random.Random(1)
    fps = []
    for _ in range(25):
        f = rng.getrandbits(64)
        fps.append(f)
        for _ in range(6):
            f ^= 1 << rng.randrange(64)
            fps.append(f)
    fps = dict(enumerate(sorted(set(fps))))
    truth = brute_classes(fps, 2)
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    df = cut(spark.createDataFrame([(signed(f),) for f in fps.values()], "fp long"))
    edges = [(r.src % (1 << 64), r.dst % (1 << 64)) for r in simhash.links(df, 2, 4, tile_rows).collect()]
    at = {f: i for i, f in fps.items()}
    parent = {i: i for i in fps}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a, b in edges:
        assert bin(a ^ b).count("1") <= 2
        x, y = sorted((root(at[a]), root(at[b])))
        parent[y] = x
    assert {i: root(i) for i in fps} == truth


def test_quality_rules(spark, docs, none):
    def counts(t):
        words = (t or "").encode().split()
        lines = [x for x in (t or "").split("\n") if x.encode().split()]
        grams = Counter(tuple(words[i : i + 5]) for i in range(len(words) - 4))
        covered = {i + k for i in range(len(words) - 4) if grams[tuple(words[i : i + 5])] > 1 for k in range(5)}
        return len(words), sum(len(w.decode()) for w in words), sum(c in "#*$%&|<>" for c in t or ""), len(lines) - len(set(lines)), len(covered)

    found = quality_rules.judge(docs).collect()
    truth = {r[0]: counts(r[1]) for r in small_docs()}
    assert len(found) == len(small_docs())
    for r in found:
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == truth[r.doc_id]
        n = truth[r.doc_id]
        assert r.base_failed == (n[0] < 10 or 100 * n[4] > 20 * n[0]) and not (r.base_failed and r.kept)
    assert quality_rules.judge(none).count() == 0
    # One line on most documents of a host: it goes, and a document of little else with it.
    rng = random.Random(2)
    line = prose(rng, 12)
    data = [(i, line + "\n" + prose(rng, 40 if i else 5), "h") for i in range(30)] + [(99, line, "other")]
    small = quality_rules.judge(spark.createDataFrame(data, "doc_id long, text string, source string")).collect()
    assert {r.doc_id for r in small if not r.kept} == {0}


def test_frequent_lines_are_removed(spark, none):
    rng = random.Random(6)
    line = "Click  HERE to subscribe"
    data = [(i, "\n".join([prose(rng, 30), line if i % 2 else line.lower(), prose(rng, 12)]), "h", "x") for i in range(20)]
    data += [(50, line + "\n" + prose(rng, 6), "h", "x"), (51, line, "other", "x"), (52, None, "h", "x"), (53, "few words", "h", "x")]
    table = spark.createDataFrame(data, "doc_id long, text string, source string, gone string")
    left = {r.doc_id: r.text for r in quality_rules.without_frequent_lines(table).collect()}
    assert set(left) == {*range(20), 51, 52, 53} and left[51] == line and left[52] is None and left[53] == "few words"
    assert all(left[i] == "\n".join(data[i][1].split("\n")[::2]) for i in range(20))
    verdicts = {r.doc_id: (r.kept, r.words_removed) for r in quality_rules.judge(table).collect()}
    assert verdicts[3] == (True, 4) and verdicts[50] == (False, 4) and verdicts[51][1] == 0
    assert quality_rules.without_frequent_lines(none).count() == 0


def test_language_fusion_against_brute_force(spark):
    """The posterior of every document from text, declared language, suffix and host priors without its own vote."""
    rng = random.Random(1)
    words = {"en": ["the", "and", "house", "river"], "fr": ["les", "rivage", "maison", "dans"], "de": ["das", "haus", "fluss", "nicht"]}
    make = lambda x, n: " ".join(rng.choice(words[x]) for _ in range(n))
    train = spark.createDataFrame([(i, make(x, 30), x) for i, x in enumerate(["en", "fr", "de"] * 20)], "doc_id long, text string, lang string")
    model = language_id.fit(train, "lang")
    data = []
    for i in range(60):
        x, y = rng.choice(list(words)), rng.choice(list(words))
        data.append((i, make(x, rng.randrange(0, 4)), rng.choice([None, x, y, "xx"]), rng.choice([None, x, "uk", "/" + y]), rng.choice([None, f"h{i % 4}"]), f"p{i % 2}"))
    table = spark.createDataFrame(data, "doc_id long, text string, d string, s string, h string, p string")
    found = {r.doc_id: r for r in language_id.identify(table, model, declared=F.col("d"), suffix=F.col("s"), host=F.col("h"), parent=F.col("p")).collect()}
    names, scores = model.languages, model.log_likelihoods([r[1] for r in data])
    vote = [int(np.argmax(v[:-1])) if v[-1] > 0 else None for v in scores]
    count = lambda keep: np.array([sum(1 for i, r in enumerate(data) if vote[i] == k and keep(i, r)) for k in range(3)], dtype=float)
    corpus = (count(lambda i, r: True) + 1) / (sum(v is not None for v in vote) + 3)
    for i, (doc_id, _, d, s, h, p) in enumerate(data):
        mine = np.array([1.0 if vote[i] == k else 0.0 for k in range(3)])
        # A host that no document voted for has the corpus's prior.
        host = count(lambda j, r: (r[4] or "") == (h or "") and r[5] == p)
        parent = (count(lambda j, r: r[5] == p) - mine + 20 * corpus)
        parent /= parent.sum()
        prior = (host - mine + 20 * parent) if host.sum() else corpus
        prior = prior / prior.sum()
        log = 0.4 * scores[i][:-1] + np.log(prior)
        if d in names:
            log += np.log([0.9 if d == n else 0.05 for n in names])
        if s is not None and s.lstrip("/") in names:
            log += np.log([0.7 if s.lstrip("/") == n else 0.15 for n in names])
        best = int(np.argmax(log))
        assert found[doc_id].confidence == pytest.approx(1 / np.exp(log - log.max()).sum(), rel=1e-6), i
        told = vote[i] is not None or d in names or (s or "").lstrip("/") in names
        assert found[doc_id].lang == (names[best] if told else None)


def test_language_id(spark, sf, docs, none):
    table = spark.read.parquet(f"{sf}/documents.parquet")
    model = language_id.fit(table.where("doc_id % 2 = 0"), "lang", fit_rows=80)
    held = table.where("doc_id % 2 = 1")
    found = language_id.identify(held, model, host=F.col("source")).join(held.select("doc_id", F.col("lang").alias("truth")), "doc_id")
    right = found.where("lang = truth").count() / found.count()
    assert right >= 0.97 and found.where("kept").count() >= 0.97 * found.count()
    assert language_id.identify(none, model).count() == 0
    odd = {r.doc_id: r for r in language_id.identify(docs, model).collect()}
    assert odd[0].lang is None and not odd[0].kept and not odd[1].kept
    # Evidence other than text decides where there is no text.
    pages = spark.createDataFrame([(1, "", "fr", "/fr"), (2, "", None, None)], "doc_id long, text string, d string, s string")
    found = {r.doc_id: r.lang for r in language_id.identify(pages, model, declared=F.col("d"), suffix=F.col("s")).collect()}
    assert found == {1: "fr", 2: None}
    urls = spark.createDataFrame([("http://a.b.de/x", '<HTML lang="fr-CA">'), ("https://m.x.org/en/1", "<html>")], "u string, h string")
    got = urls.select(language_id.address_suffix(F.col("u")), language_id.html_language(F.col("h")), language_id.host_of(F.col("u")))
    assert rows(got) == [("/en", None, "m.x.org"), ("de", "fr", "a.b.de")]


def direct_ids(text):
    from tokenizers import Tokenizer

    global _tokenizer
    if "_tokenizer" not in globals():
        _tokenizer = Tokenizer.from_file(tokens.default_tokenizer())
    return _tokenizer.encode(text or "", add_special_tokens=False).ids


ODD_TEXTS = ["é ́x a b\x85c d", "don't they'll I'M", "x<|endoftext|>y <|startoftext|>", "\x1c\x1d a\x1fb", "İSTANBUL ΣΑΣ ß", "数字123 4٤5", "w" * 300, "a\r\nb\x0bc", "The, the. THE., x's, 1, é, ,. . a.. b,. <|ENDOFTEXT|>, É."]


def test_runs_encode_like_whole_texts(sf):
    import duckdb

    texts = ODD_TEXTS + [r[0] for r in duckdb.sql(f"select text from '{sf}/documents.parquet' limit 80").fetchall()]
    with open(tokens.default_tokenizer(), encoding="utf-8") as f:
        encoder = tokens.RunEncoder(f.read())
    for t, ids in zip(texts, encoder.encode(texts)):
        assert np.frombuffer(ids, "<u4").tolist() == direct_ids(t), t[:40]


@pytest.mark.parametrize("change", ["other file", "keeps case", "splits otherwise"])
def test_files_with_other_rules_encode_whole_texts(change):
    import json

    from deltalink import _tokenizer_assets
    from tokenizers import Tokenizer

    with open(_tokenizer_assets.path("byte_bpe_50k.json") if change == "other file" else tokens.default_tokenizer(), encoding="utf-8") as f:
        rules = json.load(f)
    assert tokens.splits_at_white_space(rules) == (change != "other file")
    if change == "keeps case":
        rules["normalizer"]["normalizers"].pop()
    elif change == "splits otherwise":
        rules["pre_tokenizer"]["pretokenizers"][0]["pattern"] = {"Regex": "[a-z ]+|."}
    assert not tokens.splits_at_white_space(rules)
    plain, encoder = Tokenizer.from_str(json.dumps(rules)), tokens.RunEncoder(json.dumps(rules))
    texts = [t for t in ODD_TEXTS if "<|" not in t] + ["Two  words, THREE words", ""]
    for t, ids in zip(texts, encoder.encode(texts)):
        assert np.frombuffer(ids, "<u4").tolist() == plain.encode(t, add_special_tokens=False).ids, t[:40]


def test_packing(docs, none):
    found = packing.pack(docs).collect()
    truth = {r[0]: direct_ids(r[1]) + [1] for r in small_docs()}
    assert len({r.sequence_id for r in found}) == len(found)
    whole = {}
    for r in sorted(found, key=lambda r: (r.doc_id, r.start)):
        assert r.length in {1 << k for k in range(12)} and r.offset == 0 and r.doc_tokens == len(truth[r.doc_id]) and 1 << r.bucket == r.length
        ids = packing.unpack_ids(r.ids).tolist()
        assert ids == truth[r.doc_id][r.start : r.start + r.length]
        whole[r.doc_id] = whole.get(r.doc_id, 0) + r.length
    times = Counter(r[0] for r in small_docs())
    assert whole == {i: len(t) * times[i] for i, t in truth.items()}
    assert packing.pack(none).count() == 0 and packing.piece_lengths(5000, 2048) == [2048, 2048, 512, 256, 128, 8]


def test_token_files(spark, docs, none, tmp_path):
    path = f"file://{tmp_path}/ids"
    token_files.write(docs, path, shards=3)
    found = sorted(token_files.checksums(token_files.read(spark, path)).collect(), key=lambda r: r.start)
    ordered = sorted(small_docs(), key=lambda r: r[0])
    start = 0
    for r, d in zip(found, ordered, strict=True):
        ids = direct_ids(d[1]) + [1]
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (d[0], start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    some = token_files.read(spark, path, doc_ids=[3, 12])
    assert sorted(map(tuple, token_files.checksums(some).collect())) == sorted(tuple(r) for r in found if r.doc_id in (3, 12))
    plan = token_files.read(spark, path, doc_ids=[3]).select("doc_id", "start")._jdf.queryExecution().executedPlan().toString()
    assert "In(doc_id" in plan or "EqualTo(doc_id,3)" in plan
    assert "ids:array" not in plan
    token_files.write(none, f"file://{tmp_path}/none", shards=2)
    assert token_files.checksums(token_files.read(spark, f"file://{tmp_path}/none")).count() == 0
    lists = token_files.read(spark, path).where("doc_id = 3").first().ids
    assert lists == direct_ids("One two") + [1]


def test_line_dedup_recall_and_texts(spark, docs, none):
    rng = random.Random(7)
    base = [prose(rng, 30) for _ in range(40)]
    data, place = [], []
    for i in range(120):
        words = rng.choice(base).split()
        for _ in range(rng.randrange(0, 3)):
            words[rng.randrange(30)] = prose(rng, 1)
        data.append((i, "intro\n" + " ".join(words)))
        place.append(" ".join(words))
    table = spark.createDataFrame(data, "doc_id long, text string")

    def shingle(t):
        return {t[i : i + 5] for i in range(len(t) - 4)}

    sets = [shingle(t) for t in place]
    parent = list(range(120))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    true_pairs = [(a, b) for a, b in combinations(range(120), 2) if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]
    for a, b in true_pairs:
        x, y = sorted((root(a), root(b)))
        parent[y] = x
    gone = {i for i in range(120) if root(i) != i}
    found = {r.doc_id for r in line_dedup.removed_lines(table).where("line_no = 1").collect()}
    assert found <= gone and len(found) >= 0.97 * len(gone) and gone
    texts = dict(rows(line_dedup.drop_lines(table), "doc_id", "text"))
    assert all(texts[i] == "\n".join((["intro"] if i == 0 else []) + ([] if i in found else [place[i]])) for i in range(120))
    kept = line_dedup.drop_lines(docs)
    assert kept.columns == docs.columns and kept.count() == docs.count() and kept.where("text is null").count() == 1
    decided = line_dedup.decisions(docs)
    assert decided.count() == docs.count() and decided.where("size(removed) <> n_removed").count() == 0
    assert line_dedup.decisions(none).count() == 0


def test_warc(spark, tmp_path):
    big, small = "x" * 150 + "é", "tiny"
    data = [(5, "http://a/5", big), (3, "http://a/3", big), (7, None, small), (2, "u", small), (9, "u", None), (4, "u\r\nv", big + "\r\n\r\n"), (3, "http://a/3", big)]
    pages = spark.createDataFrame(data, "page_id long, url string, html string")
    path = f"file://{tmp_path}/w"
    warc.write(pages, path)
    found = rows(warc.read(spark, path), "page_id", "payload_bytes", "record_type", "refers_to")
    assert found == [(2, 4, "response", None), (3, 152, "response", None), (3, 152, "revisit", 3), (4, 156, "response", None), (5, 152, "revisit", 3), (7, 4, "response", None), (9, 0, "response", None)]
    assert {r.payload_digest for r in warc.read(spark, path).where("page_id in (3, 5)").collect()} == {hashlib.sha256(big.encode()).hexdigest()}
    assert warc.read_payloads(spark, path).count() == 4
    for r in warc.records(spark, path).collect():
        head, _, rest = bytes(r.record).partition(b"\r\n\r\n")
        length = int(head.rpartition(b"Content-Length: ")[2])
        assert rest[length:] == b"\r\n\r\n" and head.startswith(b"WARC/1.1\r\n")
    assert len({r.header for r in warc.read_headers(spark, path).collect()}) == 7
    # Rows that repeat a page_id are records of their own, each under its url; damage is never passed over.
    twice = spark.createDataFrame([(1, "http://b", big), (1, "http://a", big)], "page_id long, url string, html string")
    warc.write(twice, f"file://{tmp_path}/twice")
    heads = {r.record_type: r.header for r in warc.read_headers(spark, f"file://{tmp_path}/twice").collect()}
    assert "WARC-Target-URI: http://a\r\n" in heads["response"] and "WARC-Target-URI: http://b\r\n" in heads["revisit"]
    warc.read_payloads(spark, path).select(F.col("payload_digest").alias("digest"), F.encode(F.lit("other"), "UTF-8").alias("payload")).write.parquet(f"file://{tmp_path}/bad/payloads")
    spark.read.parquet(f"{path}/headers").write.parquet(f"file://{tmp_path}/bad/headers")
    with pytest.raises(Exception, match="damaged record"):
        warc.read(spark, f"file://{tmp_path}/bad").collect()
    warc.export_text(spark, path, f"file://{tmp_path}/files")
    warc.write(pages.limit(0), f"file://{tmp_path}/none")
    assert warc.read(spark, f"file://{tmp_path}/none").count() == 0


def test_mixing(spark, docs, none):
    many = spark.range(4000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 4 == 0, "rare").otherwise("big").alias("source"), F.lit("t").alias("copy"))
    found = mixing.replicate(many, targets={"rare": 0.5, "big": 0.5})
    n = dict(found.groupBy("source").count().collect())
    assert abs(n["rare"] - 2000) < 200 and abs(n["big"] - 2000) < 200
    repeats = dict(found.where("source = 'rare'").groupBy("doc_id").count().groupBy("count").count().collect())
    assert abs(repeats[1] / repeats[2] - 1) < 0.35  # a Poisson mean of 2 has equal shares of 1 and 2
    assert rows(found) == rows(mixing.replicate(many.repartition(7), targets={"rare": 0.5, "big": 0.5}))
    high = mixing.replicate(many.where("doc_id < 40"), targets={"rare": 1.0}, epochs=100.0)
    assert abs(high.count() - 4000) < 300 and high.where("source = 'big'").count() == 0
    assert mixing.replicate(none).count() == 0 and mixing.replicate(docs).columns[-2:] == ["copy", "shuffle_key"]


def brute_ppm(texts, order):
    """Counts by context in plain dictionaries."""
    counts = {}
    for t in texts:
        s = [10] * order + list(t) + [10]
        for i in range(order, len(s)):
            for k in range(order + 1):
                counts.setdefault(tuple(s[i - k : i]), Counter())[s[i]] += 1
    return counts


def brute_log10(counts, text, order):
    s = [10] * order + list(text) + [10]
    total = 0.0
    for i in range(order, len(s)):
        excluded, p = set(), 1.0
        for k in range(order, -1, -1):
            c = counts.get(tuple(s[i - k : i]))
            if c is None:
                continue
            rest = {x: n for x, n in c.items() if x not in excluded}
            if not rest:
                continue
            all_ = sum(rest.values()) + len(rest)
            if s[i] in rest:
                p *= rest[s[i]] / all_
                break
            p *= len(rest) / all_
            excluded |= set(rest)
        else:
            p *= 1 / (252 - len(excluded))
        total += np.log10(p)
    return total


def test_language_model(docs, none):
    data = small_docs()
    held = lambda i: zlib.crc32(str(i).encode()) % 7 == 2
    train = [language_model.normalised(r[1]) for r in data if not held(r[0])]
    counts = brute_ppm(train, language_model.ORDER)
    words = Counter(w for t in train for w in [*t.split(b" "), None] if w != b"")
    n, v = sum(words.values()), len(words)
    found = language_model.score(docs).collect()
    assert len(found) == len(data)
    truth = {r[0]: language_model.normalised(r[1]) for r in data}
    for r in found:
        own = [w for w in [*truth[r.doc_id].split(b" "), None] if w != b""]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held(r.doc_id), len(own), sum(words[w] > 0 for w in own), n)
        assert r.base_score == pytest.approx(sum(np.log10((words[w] + 1) / (n + v + 1)) for w in own), abs=1e-6)
        assert r.score == pytest.approx(brute_log10(counts, truth[r.doc_id], language_model.ORDER), rel=1e-9)
    assert language_model.score(none).count() == 0
    # Words that aren't common everywhere are joined; the result is the same.
    few = {(r.doc_id, r.n_known, round(r.base_score, 6)) for r in language_model.score(docs, frequent_words=4).collect()}
    assert few == {(r.doc_id, r.n_known, round(r.base_score, 6)) for r in found}


def test_a_pruned_model_keeps_the_most_frequent_nodes(spark, sf):
    """Within the limit of nodes, consistent, and worse on held-out text than the whole model."""
    table = spark.read.parquet(f"{sf}/documents.parquet")
    counts = cut(language_model.gather(table.where(~language_model.held_out_part("doc_id"))))
    whole, small = language_model.train(counts, 1 << 30)[0], language_model.train(counts, 5000)[0]
    for order in range(language_model.ORDER + 1):
        assert len(small.node_log[order]) <= 5000 and len(small.node_log[order]) >= min(2000, len(whole.node_log[order]))
        if order:
            shorter = np.uint64((1 << 8 * order) - 1)
            assert (small.nodes[order - 1].find(small.nodes[order].keys & shorter) >= 0).all()
    held_out = lambda nodes: language_model.score(table, model_nodes=nodes).where("held_out").agg(F.sum("score")).first()[0]
    assert held_out(5000) < held_out(1 << 20)


def test_codes_beyond_the_frequent_ones_keep_their_exact_scores(docs):
    """With four codes at every worker all others are joined, and scores are those of the whole model."""
    data = small_docs()
    train = [language_model.normalised(r[1]) for r in data if zlib.crc32(str(r[0]).encode()) % 7 != 2]
    counts, texts = brute_ppm(train, language_model.ORDER), {r[0]: language_model.normalised(r[1]) for r in data}
    found = language_model.score(docs, frequent_codes=4).collect()
    assert len(found) == len(data)
    for r in found:
        assert r.score == pytest.approx(brute_log10(counts, texts[r.doc_id], language_model.ORDER), rel=1e-9)


def test_language_model_predicts_held_out_text(spark, sf):
    """Held-out bytes cost far less than by chance: under 3.6 of 8 bits each."""
    table = spark.read.parquet(f"{sf}/documents.parquet").where("length(text) > 300")
    size = F.sum(F.octet_length(F.trim(F.regexp_replace("text", r"\\s+", " "))) + 1)
    cost, n = language_model.score(table).where("held_out").join(table.select("doc_id", "text"), "doc_id").agg(-F.sum("score"), size).first()
    assert cost / np.log10(2) / n < 3.6
    total = np.exp(language_model.Trie.build([(np.array([97, 98], np.uint64), np.array([3, 1]))]).log_probabilities(np.arange(256).astype(np.uint64)))
    assert abs(total.sum() - total[97] - total[98] - 254 * total[0]) < 1e-9 and abs(total[97] + total[98] + 250 * total[0] - 1) < 1e-9


def test_pipeline(spark, sf):
    import corpus_pipeline

    assert [k for k, _ in corpus_pipeline.STAGES] == ["language ID", "line dedup", "SimHash near-dedup", "mixing", "packing"]
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, seen = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, docs = docs, cut(stage(spark, docs, sf))
        assert docs.columns == columns, name
        if name == "line dedup":
            assert docs.count() == before.count()
        if name == "SimHash near-dedup":
            kept = {r.doc_id for r in simhash.near_classes(before).where("doc_id = component_id").collect()}
            assert {r.doc_id for r in docs.select("doc_id").collect()} == kept
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert packed.agg(F.sum("length")).first()[0] == sum(len(direct_ids(r.text)) + 1 for r in docs.select("text").collect())
    assert seen > 0
