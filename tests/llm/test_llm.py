"""The training-data operators against brute force, on small awkward fixtures."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

_tokenizer_assets = pytest.importorskip("missing_answers._tokenizer_assets")
from missing_answers.llm import bpe, decontaminate, exact_dedup, license_scan, line_dedup, ngram_join, quality, sentence_dedup, suffix_dedup, token_store  # noqa: E402
from missing_answers.llm import induced_sort  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, bucket int, n int, keep boolean"
VOCABULARY = _tokenizer_assets.path("byte_bpe_50k.json")


def texts():
    rng = random.Random(7)
    words = ["alpha", "beta", "gamma", "delta", "eps", "zeta", "été", "straße", "x1", "42"]
    base = [" ".join(rng.choice(words) for _ in range(n)) for n in (3, 12, 60, 200)]
    near = base[3].split()
    near[17] = "changed"
    odd = ["", None, "  ", "\n\n", "a  b\tc\n", "<|endoftext|> x<|endoftext|>", "w" * 3000, "cc by cc by", "All rights reserved. Released under the MIT License."]
    long_line = "One two three four five six. Seven eight nine ten eleven. Twelve thirteen fourteen fifteen sixteen."
    return base + [" ".join(near), base[3], base[2], base[1].upper(), *odd, *odd[:3], long_line, "Start here now. " + long_line, long_line + " End."] + ["item 1 of 9 done ok\n" + base[0]] * 6


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i * 3, t, None if i % 5 == 0 else "en", "s" if i % 3 else None, None, 1, 2, None) for i, t in enumerate(texts())]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


def got(df):
    return {r["doc_id"]: r for r in df.collect()}


def plain():
    return {i * 3: t or "" for i, t in enumerate(texts())}


LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words_of(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t.translate(LOW))


def test_license_scan(docs):
    rows = got(license_scan.license_scan(docs))
    for i, t in plain().items():
        w = words_of(t)
        at = [k for k in range(len(w)) for p in license_scan.BASE if w[k : k + len(p.split())] == p.split()]
        r = rows[i]
        assert (r.n_words, r.n_base, r.first_word, r.last_word) == (len(w), len(at), min(at, default=None), max(at, default=None))
    assert "mit" in rows[16 * 3].labels and 0 <= rows[16 * 3].score <= 1
    m = license_scan.TokenAutomaton("a <<beginOptional>> b <<endOptional>> c <<var;name=v;min=0;max=2>> d")
    ok = lambda s: m.accept(s.encode().split(), 0) is not None
    assert all(map(ok, ("a c d", "a b c d", "a b c x d", "a c x y d"))) and not any(map(ok, ("a b d", "a c x y z d", "b c d")))


def test_bpe_and_store(docs, spark):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(VOCABULARY)
    one = got(bpe.encode_and_decode(docs, VOCABULARY))
    store = token_store.write_store(docs, VOCABULARY)
    two, three, at = got(token_store.read_back(store, spark)), got(token_store.reconstruct(store, spark)), 0
    assert token_store.verify_roots(store, spark)
    for i, t in sorted(plain().items()):
        ids = tok.encode(t, add_special_tokens=False).ids
        assert one[i].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest() and one[i].n_tokens == len(ids)
        assert one[i].decoded_sha256 == hashlib.sha256(tok.decode(ids, skip_special_tokens=False).encode()).hexdigest()
        ids = [*ids, 2]
        assert (two[i].start, two[i].n_tokens, two[i].ids_crc32) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        assert three[i].ids == ids
        at += len(ids)


def test_store_reads_what_it_has_written_or_fails(docs, spark):
    store = token_store.open_store(spark, token_store.write_store(docs, VOCABULARY).path)
    assert token_store.read_back(store, spark).count() == docs.count()
    kept = spark.read.schema(token_store.RECIPES).parquet(f"{store.path}/recipes").collect()
    swap = {r.doc_id: r for r in kept if r.entry == "doc"}
    a, b = swap[3], swap[6]
    damaged = {
        "lost": [r for r in kept if r.doc_id != 3],
        "swapped": [dict(r.asDict(), doc_id={3: 6, 6: 3}.get(r.doc_id, r.doc_id)) for r in kept],
        "changed": [dict(r.asDict(), recipe=b.recipe, n=b.n, leaf=token_store.leaf_of(3, b.n, bytes(b.recipe))) if r.doc_id == a.doc_id and r.entry == "doc" else r for r in kept],
    }
    for rows in damaged.values():
        spark.createDataFrame([tuple((x if isinstance(x, dict) else x.asDict()).values()) for x in rows], token_store.RECIPES).write.mode("overwrite").parquet(f"{store.path}/recipes")
        with pytest.raises(Exception, match="Merkle|leaf"):
            token_store.read_back(store, spark).collect()


def test_segments_end_to_end():
    from tokenizers import Tokenizer

    library, own = Tokenizer.from_file(VOCABULARY), token_store.SegmentTokenizer(VOCABULARY, 2, bits=7)
    rng = random.Random(5)
    bits = [" ", "  ", "\n", " \n", "\n \n", "\t", "\u00a0 ", "\u3000", "a", "it's", "été", "42", "x" * 70, "<|endoftext|>", " <|endoftext|> ", "\U0001f600", "."]
    for _ in range(60):
        block = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 25))) for _ in range(7)]
        flat, sizes = own.encode_block([t.encode() for t in block], np.array([2], "<u2"))
        assert [x.tolist() for x in np.split(flat, np.cumsum(sizes)[:-1])] == [[*library.encode(t, add_special_tokens=False).ids, 2] for t in block]


def test_exact_dedup(docs):
    rows, by = got(exact_dedup.exact_dedup(docs)), collections.defaultdict(list)
    for i, t in plain().items():
        by[t].append(i)
    for i, t in plain().items():
        assert (rows[i].keep_id, rows[i].group_size, rows[i].kept) == (max(by[t]), len(by[t]), i == max(by[t]))


def test_jaccard(docs):
    rows, sets = got(ngram_join.jaccard_components(docs)), {}
    for i, t in plain().items():
        w = re.findall("[^\x20\x09-\x0d]+", t.translate(LOW))
        sets[i] = set(zip(*[w[k:] for k in range(5)])) if len(w) >= 5 else ({tuple(w)} if w else set())
    low = {i: i for i in sets}
    for _ in sets:
        for a in sets:
            for b in sets:
                n = len(sets[a] & sets[b])
                if n and 100 * n >= 75 * len(sets[a] | sets[b]):
                    low[a] = min(low[a], low[b])
    assert {i: (r.n_shingles, r.component_id) for i, r in rows.items()} == {i: (len(sets[i]), low[i]) for i in sets}


def test_blocks_of_a_pool(docs):
    whole, split = (got(ngram_join.jaccard_components(docs, pool_sets=n)) for n in (5000, 2))
    assert whole == split


def test_divide_skip():
    rng = random.Random(2)
    for _ in range(200):
        lists = [sorted(rng.sample(range(30), rng.randint(1, 20))) for _ in range(rng.randint(1, 12))]
        t = rng.randint(1, 8)
        assert ngram_join.divide_skip(lists, t) == [x for x in range(30) if sum(x in y for y in lists) >= t]


@pytest.mark.parametrize("block", [3, 1 << 20])
def test_suffix_sorting(block, monkeypatch):
    """Order and common prefixes, with strings many times as long as `memory`, so that queues, names and results go to
    files and the names of names are induced again."""
    monkeypatch.setattr(induced_sort, "BLOCK", block)
    rng = random.Random(1)
    for _ in range(150):
        t = bytes(rng.randrange(rng.randint(1, 4)) for _ in range(rng.randint(1, 90)))
        a, cap = np.frombuffer(t, np.uint8), rng.choice((3, 7, 100))
        order, shared = induced_sort.suffix_array(a, 4, cap, memory=rng.choice((16, 200, 1 << 20)))
        assert sorted(order.tolist()) == list(range(len(t)))
        if cap == 100:
            assert order.tolist() == sorted(range(len(t)), key=lambda i: t[i:])
        for k, n in enumerate(shared.tolist()):
            x, y = (t[order[k - 1] :], t[order[k] :]) if k else (b"", b"")
            assert x[:cap] <= y[:cap] and n == next((j for j in range(min(cap, len(x), len(y))) if x[j] != y[j]), min(cap, len(x), len(y)))


@pytest.mark.parametrize("memory", [suffix_dedup.MEMORY, 300])
def test_substring_dedup(docs, memory):
    rows, seen = got(suffix_dedup.substring_dedup(docs, memory=memory)), set()
    for i, t in sorted(plain().items()):
        b = t.encode()
        gone = np.zeros(len(b), bool)
        mine = {b[p : p + 50] for p in range(len(b) - 49)}
        for p in range(len(b) - 49):
            if b[p : p + 50] in seen:
                gone[p : p + 50] = True
        seen |= mine
        kept = np.frombuffer(b, np.uint8)[~gone].tobytes()
        spans = int(np.count_nonzero(gone & ~np.append(False, gone[:-1]))) if len(b) else 0
        assert (rows[i].n_bytes, rows[i].n_removed, rows[i].n_spans, bytes(rows[i].kept)) == (len(b), int(gone.sum()), spans, kept)


def test_sentences(docs):
    rows, seen = got(sentence_dedup.sentence_dedup(docs)), set()
    run = sentence_dedup.RUN
    for i, t in sorted(plain().items()):
        p = sentence_dedup.sentences(t.encode())
        assert b"".join(p) == t.encode()
        gone = set()
        for k in range(len(p) - run + 1):
            key = tuple(b" ".join(x.split()) for x in p[k : k + run])
            gone |= set(range(k, k + run)) if key in seen else set()
            seen.add(key)
        kept = b"".join(x for k, x in enumerate(p) if k not in gone)
        spans = sum(k in gone and k - 1 not in gone for k in range(len(p)))
        r = rows[i]
        assert (r.n_sentences, r.n_removed, r.n_spans, r.removed_bytes) == (len(p), len(gone), spans, len(t.encode()) - len(kept))
        assert r.kept_text == kept.decode() and r.kept_sha256 == hashlib.sha256(kept).hexdigest()


def test_short_sentences_are_spans_too(spark):
    text = " ".join(f"Word {chr(97 + k % 26)}{k}." for k in range(40))
    rows = got(sentence_dedup.sentence_dedup(spark.createDataFrame([(1, text), (2, text)], "doc_id long, text string")))
    assert (rows[1].kept_text, rows[2].kept_text) == (text, "")


def test_passages_in_two_texts_and_chance_neighbours(spark):
    """A passage of 52 words in two long sentences, each time in the midst of a sentence; and three one-word sentences."""
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    clause = lambda n: " ".join(word() for _ in range(n))
    passage = f"{clause(9)}, {clause(9)}, {clause(8)}. {clause(9)}; {clause(8)}, {clause(9)}"
    rows = [(k, f"{clause(12)}. {clause(7)} {passage} {clause(5)}. {clause(11)}.") for k in (1, 2)]
    rows += [(k, f"{clause(12)}. Is. The. By. {clause(11)}. {clause(9)}.") for k in (3, 4)]
    rows = got(sentence_dedup.sentence_dedup(spark.createDataFrame(rows, "doc_id long, text string")))
    assert [rows[k].n_removed > 0 for k in (1, 2, 3, 4)] == [False, True, False, False]


def test_lines(docs):
    for first in (False, True):
        rows = got(line_dedup.line_dedup(docs, keep_first=first))
        hit = [i for i, t in plain().items() if t.startswith("item 1 of 9")]
        assert all(("item" in rows[i].text) == (first and i == min(hit)) for i in hit)
        assert all(rows[i].text == t for i, t in plain().items() if i not in hit and rows[i].n_dropped == 0)


def test_long_lines_share_a_template(spark):
    rng = random.Random(3)
    common = [rng.choice(("alpha", "beta", "gamma")) for _ in range(40)]
    one_off = [" ".join([*common[:20], word, *common[21:]]) for word in ("ash", "birch", "cedar", "elm", "fir")]
    other = " ".join([*common[:3], *("aaa",) * 37])  # the same leaf, too far from the seed
    texts = [f"{line}\nown {word}" for line, word in zip(one_off, "abcde")] + [other, " ".join(common[:39])]
    rows = got(line_dedup.line_dedup(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")))
    assert [rows[i].text for i in range(7)] == ["own a", "own b", "own c", "own d", "own e", *texts[5:]]


def test_short_lines_recur(spark):
    texts = [f"Menu\n\nown text {word}\nRead more" for word in ("ash", "birch", "cedar", "elm", "fir")] + ["Rare\n\n"] * 4
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for first in (False, True):
        rows = got(line_dedup.line_dedup(docs, keep_first=first))
        assert [rows[i].text for i in range(9)] == [t if i > 4 or first and i == 0 else "\n".join(t.split("\n")[1:3]) for i, t in enumerate(texts)]


def test_decontamination(docs, spark):
    items = [(1, plain()[6]), (2, "cc by"), (3, None), (4, ""), (2, "cc by")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    rows = got(decontaminate.decontaminate(docs, bench))
    blocks = got(decontaminate.find_hits(docs, bench, max_bytes=1))
    for i, t in plain().items():
        w, hit, who = words_of(t), set(), set()
        for item, text in items:
            v = words_of(text or "")
            n = min(10, len(v))
            for a in range(len(v) - n + 1) if n else ():
                for k in range(len(w) - n + 1):
                    if w[k : k + n] == v[a : a + n]:
                        hit |= set(range(k, k + n))
                        who.add(str(item))
        r = rows[i]
        assert (r.n_words, r.n_hit, r.n_items, r.contaminated) == (len(w), len(hit), len(who), bool(hit))
        assert r.items_sha256 == hashlib.sha256(",".join(sorted(who)).encode()).hexdigest()
        assert sorted(hit) == blocks[i].hit_words
        assert [words_of(t[s.start : s.stop]) for s in r.spans] == [words_of(t[s.start : s.stop]) for s in blocks[i].spans]


def test_quality_held_out(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    fit_on, held = labels.where("doc_id % 2 = 0"), labels.where("doc_id % 2 = 1")
    rows = quality.classify(docs, quality.train(docs, fit_on)).join(held.select("doc_id", F.col("quality").alias("y")), "doc_id")
    n = rows.groupBy("y", "keep").count().collect()
    right = sum(r["count"] for r in n if r.keep == (r.y == 1))
    assert right / sum(r["count"] for r in n) > 0.97
    none = quality.classify(docs.limit(5), quality.train(docs, labels.limit(0)))
    assert none.count() == 5


def test_empty_tables(docs, spark):
    empty = docs.limit(0)
    bench = spark.createDataFrame([], "item_id long, text string")
    for df in (
        license_scan.license_scan(empty),
        bpe.encode_and_decode(empty, VOCABULARY),
        exact_dedup.exact_dedup(empty),
        ngram_join.jaccard_components(empty),
        suffix_dedup.substring_dedup(empty),
        sentence_dedup.sentence_dedup(empty),
        line_dedup.line_dedup(empty),
        decontaminate.decontaminate(empty, bench),
        token_store.read_back(token_store.write_store(empty, VOCABULARY), spark),
    ):
        assert df.count() == 0


def test_pipeline(spark):
    import corpus_pipeline as P

    d = "/root/testdata/sf0.001"
    docs, before = spark.read.parquet(f"{d}/documents.parquet"), None
    for name, stage in P.STAGES:
        after = stage(spark, docs, d).persist()
        if name != "bpe":
            assert after.columns == docs.columns
        if name == "decontamination":
            bench = [words_of(r.text or "") for r in spark.read.parquet(f"{d}/benchmark.parquet").collect()]
            windows = {tuple(v[k : k + min(10, len(v))]) for v in bench for k in range(max(0, len(v) - min(10, len(v)) + 1)) if v}
            sizes = {len(x) for x in windows}
            dirty = {r.doc_id for r in docs.collect() for w in [words_of(r.text or "")] if any(tuple(w[k : k + n]) in windows for n in sizes for k in range(len(w) - n + 1))}
            assert {r.doc_id for r in after.collect()} == {r.doc_id for r in docs.collect()} - dirty
        before, docs = docs, after
    assert before.count() == docs.count() and docs.where("NOT same_text").count() == 0
    assert P.run(spark, d).count() == docs.count()


def test_join_stage_keeps_null_ids(spark):
    import corpus_pipeline as P

    text = "one two three four five six seven eight"
    rows = [(None, text), (None, text), (7, text), (3, text), (9, "some other words that nobody else has here"), (None, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = P.join_stage(spark, docs, "").collect()
    assert sorted(map(str, kept)) == sorted(map(str, docs.where("doc_id IS NULL OR doc_id IN (3, 9)").collect()))


def test_only_snippets_with_a_shared_window_are_sorted():
    from missing_answers.llm.suffix_dedup import Snippets, _pack, _unpack

    common = bytes(range(50))
    texts = [b"abcd" + common + b"x", b"q" * 60, common + b"yz", b"p" * 30 + common[:25], b"pp" + common]
    size = np.array([len(t) for t in texts])
    own = Snippets(np.zeros(5, np.uint64), np.array([7, 7, 9, 9, 7]), size, np.array([1, 2, 1, 1, 1]), np.array([10, 1, 2, 5, 6, 8]), np.frombuffer(b"".join(texts), np.uint8))
    left = own.sharing(50)
    assert left.doc.tolist() == [7, 9, 7] and left.size.tolist() == [50] * 3 and left.text.tobytes() == common * 3
    assert left.starts.tolist() == [14, 5, 10] and left.n_starts.tolist() == [1, 1, 1]
    assert not len(own.take(np.array([0, 1, 4])).sharing(50).doc)  # one document only
    rng = np.random.default_rng(2)
    tokens, docs = rng.integers(0, 1 << 48, 5000).astype(np.uint64), rng.integers(-40, 40, 5000)
    where, blobs = _pack(700, tokens, docs)
    pairs = [(b, *p) for b, blob in zip(where.tolist(), blobs) for p in zip(*(x.tolist() for x in _unpack(blob)))]
    assert sorted(pairs) == sorted((int(t) % 700, int(t), int(d)) for t, d in zip(tokens, docs))
