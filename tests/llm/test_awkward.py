"""One table with nulls, empty and long texts, ties, repeated ids and rows, and columns named like the operators' own,
through all ten operators and every stage of the pipeline, against brute force."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash

_tokenizer_assets = pytest.importorskip("missing_answers._tokenizer_assets")
from missing_answers.llm import bpe, decontaminate, exact_dedup, license_scan, line_dedup, ngram_join, quality, sentence_dedup, suffix_dedup, token_store  # noqa: E402

VOCABULARY = _tokenizer_assets.path("byte_bpe_50k.json")
OWN = "keep quality evidence_micro host_posterior site_posterior n_lines n_dropped kept_lines judged _id _drop digest salt part number token_ids bucket blob n class_id component pool first_of_group".split()
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long" + "".join(f", {c} string" for c in OWN)
LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def rows():
    rng = random.Random(11)
    words = ["alpha", "Beta", "gamma", "delta", "été", "straße", "x1", "cc", "by"]
    some = lambda n: " ".join(rng.choice(words) for _ in range(n))
    a, b, long = some(40), some(60) + ". End of it. " + some(30), some(9000)
    near = a.replace("alpha", "omega", 1)
    lines = "same line here\nown\nsame line here"
    made = [(1, a), (1, b), (1, a), (None, a), (None, None), (None, ""), (2, a), (2, b), (3, None), (3, ""), (4, near), (4, near)]
    made += [(5, long), (6, long + " tail"), (7, a + " " + b), (8, "word"), (9, " \n\t "), (10, "<|endoftext|>" + a)]
    made += [(k, f"same line here\nown {chr(97 + k % 26)}") for k in range(20, 27)] + [(20, lines), (None, lines)]
    return [(i, t, None if k % 3 else "en", "s" if k % 2 else None, None, *["x"] * len(OWN)) for k, (i, t) in enumerate(made)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(rows(), SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(1, 1, 0), (1, 1, 0), (5, 0, 0), (None, 1, 0), (8, None, 0), (8, 0, 0), (99, 1, 0)], "doc_id long, quality int, toxic int")


def plain():
    return [(r[0], r[1] or "") for r in rows()]


def key(t):
    return np.int64(np.uint64(xxhash.xxh64(t.encode(), seed=42).intdigest())).item()


def same(found, wanted):
    assert Counter(map(tuple, found)) == Counter(map(tuple, wanted))


def words_of(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t.translate(LOW))


def test_license_scan(docs):
    got = license_scan.license_scan(docs).select("doc_id", "n_words", "n_base").collect()
    base = [p.split() for p in license_scan.BASE]
    same(got, [(i, len(w), sum(w[k : k + len(p)] == p for p in base for k in range(len(w)))) for i, t in plain() for w in [words_of(t)]])


def test_quality(docs, labels):
    model = quality.train(docs, labels)
    texts = {1: None}
    y = {1: 1.0, 5: 0.0, 8: 0.0}
    x = [(quality.features(t.encode()), y[i]) for i, t in plain() if i in y]
    fitted = quality.fit(np.array([v for v, _ in x]), np.array([v for _, v in x]))
    assert np.allclose(model.weights, fitted.weights) and texts
    got = quality.classify(docs, model)
    assert [c for c in got.columns if c not in quality.ADDED] == [c for c in docs.columns if c not in quality.ADDED]
    sites, rated = defaultdict(list), []
    for r in rows():
        p = int(np.rint(model.probability(np.array([quality.features((r[1] or "").encode())]))[0] * 1e6))
        rated.append((r[0], r[3] or "", r[2] or "", p))
        sites[r[3] or "", r[2] or ""].append(p)
    hosts = defaultdict(list)
    for (h, _), v in sites.items():
        hosts[h] += v
    every = [p for v in sites.values() for p in v]
    mean = min(max(sum(every) / 1e6 / len(every), 1e-6), 1 - 1e-6)

    def strength(groups, centre, free):
        spread = sum(round((sum(v) / len(v) / 1e6 - centre(k)) ** 2 * len(v) * 1e6) for k, v in groups.items()) / 1e6 / len(every)
        between = spread - mean * (1 - mean) * (len(groups) - free) / len(every)
        return 1e4 if between <= 0 else round(min(max(mean * (1 - mean) / between - 1, 1.0), 1e4), 6)

    top = strength(hosts, lambda k: mean, 0)
    low = strength(sites, lambda k: sum(hosts[k[0]]) / len(hosts[k[0]]) / 1e6, len(hosts))
    host = {h: (top * mean + sum(v) / 1e6) / (top + len(v)) for h, v in hosts.items()}
    site = {k: (low * host[k[0]] + sum(v) / 1e6) / (low + len(v)) for k, v in sites.items()}
    odds = lambda p: np.log(min(max(p, 1e-6), 1 - 1e-6) / (1 - min(max(p, 1e-6), 1 - 1e-6)))
    wanted = []
    for i, h, p, micro in rated:
        z = odds(micro / 1e6) + 0.25 * (odds(site[h, p]) - odds(mean))
        wanted.append((i, micro, round(site[h, p], 9), round(1 / (1 + np.exp(-z)), 9), bool(1 / (1 + np.exp(-z)) >= 0.5)))
    same([(r.doc_id, r.evidence_micro, round(r.site_posterior, 9), round(r.quality, 9), r.keep) for r in got.collect()], wanted)
    same(quality.kept(docs, model).select("doc_id", "text", "keep").collect(), [(r[0], r[1], "x") for r, w in zip(rows(), wanted) if w[4]])


def test_tokens(docs, spark):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(VOCABULARY)
    ids = [(i, library.encode(t, add_special_tokens=False).ids) for i, t in plain()]
    crc = lambda x: zlib.crc32(np.array(x, "<u4").tobytes())
    got = token_store.read_back(token_store.write_store(docs, VOCABULARY), spark).collect()
    same([(r.doc_id, r.n_tokens, r.ids_crc32) for r in got], [(i, len(x) + 1, crc([*x, 2])) for i, x in ids])
    at = 0
    for r in sorted(got, key=lambda r: r.start):
        assert r.start == at
        at += r.n_tokens
    assert [r.doc_id or -1 for r in sorted(got, key=lambda r: r.start)] == sorted(i or -1 for i, _ in ids)
    sha = lambda x: hashlib.sha256(x).hexdigest()
    same(
        bpe.encode_and_decode(docs, VOCABULARY).collect(),
        [(i, len(x), sha(np.array(x, "<u4").tobytes()), sha(library.decode(x, skip_special_tokens=False).encode())) for i, x in ids],
    )


def test_long_words_merge_alike():
    from tokenizers import Tokenizer

    library, own, rng = Tokenizer.from_file(VOCABULARY), bpe.BytePairEncoder(VOCABULARY), random.Random(4)
    for n in (bpe.LONG - 1, bpe.LONG, bpe.LONG + 1, 4000):
        for letters in ("ab", "theinganr", "éàü", "0123456789"):
            word = "".join(rng.choice(letters) for _ in range(n))
            assert own.encode(word) == library.encode(word, add_special_tokens=False).ids


def test_substrings(docs):
    order = sorted({(i, key(t), t) for i, t in plain() if i is not None})
    seen, result = set(), {}
    for i, k, t in order:
        b = t.encode()
        gone = np.zeros(len(b), bool)
        for p in range(len(b) - 49):
            if b[p : p + 50] in seen:
                gone[p : p + 50] = True
        seen |= {b[p : p + 50] for p in range(len(b) - 49)}
        result[i, t] = int(gone.sum()), np.frombuffer(b, np.uint8)[~gone].tobytes()
    got = suffix_dedup.substring_dedup(docs).select("doc_id", "n_bytes", "n_removed", "kept").collect()
    same([(r[0], r[1], r[2], bytes(r[3])) for r in got], [(i, len(t.encode()), *result.get((i, t), (0, t.encode()))) for i, t in plain()])


def test_sentences(docs):
    run, seen, result = sentence_dedup.RUN, set(), {}
    for i, _, t in sorted({(i, key(t), t) for i, t in plain() if i is not None}):
        p = sentence_dedup.sentences(t.encode())
        gone = set()
        for k in range(len(p) - run + 1):
            name = tuple(b" ".join(x.split()) for x in p[k : k + run])
            gone |= set(range(k, k + run)) if name in seen else set()
            seen.add(name)
        result[i, t] = len(gone), b"".join(x for k, x in enumerate(p) if k not in gone).decode()
    got = sentence_dedup.sentence_dedup(docs).select("doc_id", "n_removed", "kept_text").collect()
    same(got, [(i, *result.get((i, t), (0, t))) for i, t in plain()])


def shingles(t):
    w = re.findall("[^\x20\x09-\x0d]+", t.translate(LOW))
    return frozenset(zip(*[w[k:] for k in range(5)])) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def test_jaccard(docs):
    sets = [shingles(t) for _, t in plain()]
    named = defaultdict(lambda: 1 << 60)  # the smallest id of each set
    for (i, _), s in zip(plain(), sets):
        if i is not None:
            named[s] = min(named[s], i)
    distinct = [s for s in set(sets) if s and s in named]
    low = {s: named[s] for s in distinct}
    for _ in distinct:
        for s in distinct:
            for r in distinct:
                if 100 * len(s & r) >= 75 * len(s | r) or named[s] == named[r]:
                    low[s] = min(low[s], low[r])
    wanted = [(i, len(s), (low.get(s) if s else i)) for (i, _), s in zip(plain(), sets)]
    for pool_sets in (2_000, 2):
        same(ngram_join.jaccard_components(docs, pool_sets=pool_sets).select("doc_id", "n_shingles", "component_id").collect(), wanted)


def test_decontamination(docs, spark):
    items = [(1, rows()[0][1]), (1, rows()[0][1]), (2, "cc by"), (3, None), (4, ""), (None, "alpha"), (5, "words that stand nowhere")]
    bench = spark.createDataFrame([(i, t, "x", "y") for i, t in items], "item_id long, text string, doc_id string, n string")
    wanted = []
    for i, t in plain():
        w, hit, who = words_of(t), set(), set()
        for item, text in items:
            v = words_of(text or "") if item is not None else []
            n = min(10, len(v))
            for a in range(len(v) - n + 1) if n else ():
                for k in range(len(w) - n + 1):
                    if w[k : k + n] == v[a : a + n]:
                        hit |= set(range(k, k + n))
                        who.add(str(item))
        wanted.append((i, len(w), len(hit), len(who), hashlib.sha256(",".join(sorted(who)).encode()).hexdigest(), bool(hit)))
    same(decontaminate.decontaminate(docs, bench).drop("spans").collect(), wanted)
    for size in (1 << 20, 1):
        clean = decontaminate.without_contaminated(docs, bench, max_bytes=size)
        assert clean.columns == docs.columns
        same(clean.select("doc_id", "text", "n").collect(), [(r[0], r[1], "x") for r, w in zip(rows(), wanted) if not w[5]])


@pytest.mark.parametrize("digest", ["sha256", "length"])
def test_exact(docs, digest):
    """With a digest that many contents share, contents themselves decide."""
    from pyspark.sql import functions as F

    by = defaultdict(list)
    for i, t in plain():
        by[t].append(i)
    best = {t: max((i for i in v if i is not None), default=None) for t, v in by.items()}
    wanted = [(i, best[t], len(by[t]), i == best[t], hashlib.sha256(t.encode()).hexdigest()) for i, t in plain()]
    options = {} if digest == "sha256" else {"digest": lambda c: F.length(c).cast("string")}
    same(exact_dedup.exact_dedup(docs, **options).collect(), wanted)


def test_lines(docs):
    got = line_dedup.line_dedup(docs)
    assert set(got.columns) == set(docs.columns)
    recurring = "same line here"
    gone = lambda t: [x for x in t.split("\n") if x != recurring]
    kept = lambda t: "\n".join(gone(t))
    ids = {i for i, t in plain() if recurring in t}
    assert len(ids) >= 5
    own = [t for _, t in plain() if recurring in t]
    found = {(r.doc_id, r.text) for r in got.collect() if r.doc_id in ids and r.text and "own" in r.text}
    assert all(recurring not in t for _, t in found)
    same(
        [(r.doc_id, r.text, r.n_lines, r.n_dropped) for r in got.where("text LIKE 'own%' AND text NOT LIKE '%ownx%'").collect() if r.text == "own"],
        [(i, kept(t), len(t.split("\n")), len(t.split("\n")) - len(gone(t))) for i, t in plain() if kept(t) == "own"],
    )
    assert own and got.count() == len(rows())


def test_stages(docs, spark, tmp_path):
    """Every stage on the awkward table: its columns, what it keeps, and an empty table."""
    import corpus_pipeline as P

    d = str(tmp_path)
    spark.createDataFrame([(1, 1, 0), (5, 0, 0), (8, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(1, "<none> of these words stands anywhere")], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    docs.write.parquet(f"{d}/documents.parquet")
    for name, stage in P.STAGES:
        empty = stage(spark, docs.limit(0), d)
        after = stage(spark, docs, d)
        assert empty.count() == 0
        if name != "bpe":
            assert after.columns == docs.columns == empty.columns
        if name in ("line_dedup", "decontamination", "bpe"):
            same(after.select("doc_id").collect(), [(r[0],) for r in rows()])
        if name == "ngram_join":
            sets = {shingles(t) for i, t in plain() if i is not None}
            low = {(r.doc_id, r.n_shingles, r.component_id) for r in ngram_join.jaccard_components(docs.where("doc_id IS NOT NULL")).collect()}
            stay = {i for i, _, c in low if i == c}
            assert sets and {r.doc_id for r in after.collect()} == stay | {None}
            assert after.where("doc_id IS NULL").count() == sum(r[0] is None for r in rows())
    assert P.run(spark, d).columns == ["doc_id", "n_tokens", "ids", "same_text"]
