"""N-gram Jaccard self-join by T-occurrence search (DivideSkip).

1. Each document's distinct word shingles are hashed to a sorted set; documents with equal sets form a class, whose
   smallest doc_id stands for it.
2. Sets are exchanged by shingle, packed, and each shingle's frequency among the sets is counted. A set of n links
   only if ceil(t n) of its shingles or more are held by other sets too; all other sets leave.
3. With shingles ordered from rare to frequent, two sets that link share one of their first n - ceil(t n) + 1. Sets
   that share such a shingle, directly or through others, form pools.
4. Inside a pool an inverted index is searched for each set: the shortest lists are heap-merged, the long ones probed
   by binary search, and sets reaching the required overlap are checked exactly. Lists that hold only sets already
   known to be connected with the searcher are skipped, so a pool of near copies costs no pairs. A pool over
   `pool_sets` sets is searched in blocks, then what shingles held by several components leave open (_split_links).
5. Links found become components.

Shingles and survivors travel packed, one row for each block or task and place, and a task holds one place at a time.
Nothing is capped: every link between different sets is either found or implied by links found. Packed shingles keep
40 bits beside their place, so a rare false match can only keep a set too long, never lose a link. Null, empty and
wordless texts have empty sets and link with nothing. Rows that repeat a doc_id are all returned, each by its own text;
two texts whose smallest doc_id is the same count as linked. Rows without a doc_id get the component of the rows with
their text, or none (null) if no such row has an id. Other columns are not read.
"""

from __future__ import annotations

import hashlib
import heapq
from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import buckets_for, byte_rows, discard, give_back, id_and_text, written
from .components import components
from .hashing import LOWER, U, shingle_sets

WIDTH, SIMILARITY = 5, 75
SALTS = 16


def least_overlap(n: int, percent: int = SIMILARITY) -> int:
    """Shingles that a set of n must share with any set it links with."""
    return -(-percent * n // 100)


def linked(common: int, a: int, b: int, percent: int = SIMILARITY) -> bool:
    return 100 * common >= percent * (a + b - common) and common > 0


def _runs(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the runs of equal values begin and end."""
    begins = np.flatnonzero(np.append(True, x[1:] != x[:-1])) if len(x) else np.zeros(0, np.int64)
    return begins, np.append(begins[1:], len(x)).astype(np.int64)[: len(begins)]


# ---- the search inside a pool --------------------------------------------------------------------------------------


class Forest:
    def __init__(self, n: int):
        self.up = list(range(n))

    def root(self, a: int) -> int:
        up = self.up
        while up[a] != a:
            up[a] = up[up[a]]
            a = up[a]
        return a

    def join(self, a: int, b: int) -> None:
        a, b = self.root(a), self.root(b)
        if a != b:
            self.up[max(a, b)] = min(a, b)


def _merged(lists: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Members of ascending lists in order, and how many lists hold each: by a heap, or a merge sort of the runs."""
    if sum(map(len, lists)) <= 256:
        got = [(m, sum(1 for _ in same)) for m, same in groupby(heapq.merge(*(x.tolist() for x in lists)))]
        return np.array([m for m, _ in got], np.int64), np.array([c for _, c in got], np.int64)
    runs = np.sort(np.concatenate(lists), kind="stable")
    begins, ends = _runs(runs)
    return runs[begins].astype(np.int64), ends - begins


def t_occurrence(lists: list[np.ndarray], overlap: int) -> tuple[np.ndarray, np.ndarray]:
    """Members of `overlap` lists or more, and their numbers of lists. Lists are ascending and not empty; the longest
    are probed by binary search, the others merged."""
    if len(lists) < overlap:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    lists = sorted(lists, key=len)
    n_long = min(overlap - 1, int(overlap / (0.01 * np.log2(len(lists[-1]) + 2) + 1)))
    members, counts = _merged(lists[: len(lists) - n_long])
    for left in range(n_long, -1, -1):
        hopeful = counts >= overlap - left
        if not hopeful.all():
            members, counts = members[hopeful], counts[hopeful]
        if not left or not len(members):
            break
        held = lists[len(lists) - left]
        at = np.searchsorted(held, members)
        counts = counts + (held[np.minimum(at, len(held) - 1)] == members)
    return members, counts


def divide_skip(lists: list[list[int]], overlap: int) -> list[int]:
    """Members of `overlap` lists or more."""
    return t_occurrence([np.array(x, np.int64) for x in lists], overlap)[0].tolist()


class Pool:
    """Sets over the shingles that two of them share, with an inverted index."""

    def __init__(self, sets: list[np.ndarray], percent: int):
        self.percent = percent
        self.sizes = np.array([len(s) for s in sets])
        owner = np.repeat(np.arange(len(sets)), self.sizes)
        _, number, often = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
        shared = often[number] > 1  # what one set alone holds adds to no overlap
        rank = np.empty(len(often), np.int64)
        rank[np.argsort(often, kind="stable")] = np.arange(len(often))
        self.token, self.owner = rank[number[shared]], owner[shared]  # numbered from rare to frequent
        order = np.lexsort((self.token, self.owner))
        self.token, self.owner = self.token[order], self.owner[order]
        self.edges = np.searchsorted(self.owner, np.arange(len(sets) + 1))
        self.least = np.array([least_overlap(n, percent) for n in self.sizes.tolist()])
        self.mark = np.zeros(len(often), bool)
        self.open_only(np.ones(len(sets), bool))

    def tokens(self, x: int) -> np.ndarray:
        return self.token[self.edges[x] : self.edges[x + 1]]

    def open_only(self, is_open: np.ndarray) -> None:
        """Index the open sets only."""
        mine = is_open[self.owner]
        token, owner = self.token[mine], self.owner[mine]
        order = np.argsort(token, kind="stable")
        self.posted, self.members = token[order], owner[order]
        self.begins, self.ends = _runs(self.posted)
        self.place = np.full(len(self.mark), -1, np.int64)
        self.place[self.posted[self.begins]] = np.arange(len(self.begins))

    def held(self, token: int) -> np.ndarray:
        k = self.place[token]
        return self.members[self.begins[k] : self.ends[k]]

    def linked(self, x: int, y: int) -> bool:
        self.mark[self.tokens(x)] = True
        common = int(np.count_nonzero(self.mark[self.tokens(y)]))
        self.mark[self.tokens(x)] = False
        return linked(common, int(self.sizes[x]), int(self.sizes[y]), self.percent)

    def likely_links(self, forest: Forest) -> None:
        """Join each set with the first and the last set before it in some of its lists, where they link."""
        for x in range(len(self.sizes)):
            mine = self.tokens(x)
            if len(mine) < self.least[x]:
                continue
            tried: set[int] = set()
            for t in mine[:: max(1, len(mine) // 6)].tolist():
                held = self.held(t)
                at = int(np.searchsorted(held, x))
                for y in {int(held[0]), int(held[at - 1])} if at else ():
                    if y not in tried and forest.root(x) != forest.root(y):
                        tried.add(y)
                        if self.linked(x, y):
                            forest.join(x, y)

    def open_sets(self, label: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which sets may still link with another component, and which shingles several components hold.

        What links two components is held by both of them, so a set with fewer than its least overlap in such shingles
        is done; without it other shingles may be held by one component only, and so on until nothing changes.
        """
        is_open, mixed = np.ones(len(label), bool), np.zeros(len(self.mark), bool)
        while True:
            self.open_only(is_open)
            mixed[:] = False
            if len(self.begins):
                found = label[self.members]
                several = np.minimum.reduceat(found, self.begins) != np.maximum.reduceat(found, self.begins)
                mixed[self.posted[self.begins[several]]] = True
            after = is_open & (np.bincount(self.owner, mixed[self.token], len(label)) >= np.maximum(self.least, 1))
            if (after == is_open).all():
                return is_open, mixed
            is_open = after


def pool_components(sets: list[np.ndarray], percent: int = SIMILARITY) -> list[int]:
    """For each set, the smallest number of a set that it is connected with by links."""
    forest, pool = Forest(len(sets)), Pool(sets, percent)
    pool.likely_links(forest)
    label = np.array([forest.root(x) for x in range(len(sets))])
    is_open, mixed = pool.open_sets(label)
    wanted = np.flatnonzero(is_open)
    if len(wanted):
        members = np.bincount(label[wanted], minlength=len(sets))
        wanted = wanted[label[wanted] != members.argmax()]  # the others find their links with the largest component
        for x in wanted[np.argsort(members[label[wanted]], kind="stable")].tolist():
            lists = [pool.held(t) for t in pool.tokens(x)[mixed[pool.tokens(x)]].tolist()]
            found, common = t_occurrence(lists, int(pool.least[x]))
            good = 100 * common >= percent * (pool.sizes[x] + pool.sizes[found] - common)
            for other in np.unique(label[found[good]]).tolist():
                if other != label[x]:
                    forest.join(x, other)
                    low, high = sorted((other, int(label[x])))
                    label[label == high] = low
    return label.tolist()


# ---- stages --------------------------------------------------------------------------------------------------------


def _digest(s: np.ndarray) -> bytes:
    return hashlib.blake2b(s.tobytes(), digest_size=16).digest()


BY_SHINGLE, DOCUMENTS, BY_SET = 0, 1, 2
PACKED = "kind int, place int, blob binary"
ARROW_PACKED = pa.schema([("kind", pa.int32()), ("place", pa.int32()), ("blob", pa.binary())])
STAGE = "doc_id long, n long, digest binary, set_key long, tokens array<long>"
DOC = np.dtype([("doc_id", "<i8"), ("known", "u1"), ("n", "<i8"), ("digest", "V16")])


def _packed_rows(kind: int, places: np.ndarray, blobs: list[bytes]) -> pa.RecordBatch:
    columns = [pa.array([kind] * len(blobs), pa.int32()), pa.array(places, pa.int32()), pa.array(blobs, pa.binary())]
    return pa.RecordBatch.from_arrays(columns, schema=ARROW_PACKED)


def _dealt(packed: DataFrame, tasks: int) -> DataFrame:
    """Place p goes to task p mod tasks, whole and in order of places, so that a task holds one place at a time."""
    return packed.repartitionById(tasks, F.pmod("place", F.lit(tasks)).cast("int")).sortWithinPartitions("place")


def _by_place(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[tuple[int, bytes]]]]:
    """(place, its (kind, blob) pairs), from rows in order of places."""
    name, held = None, []
    for whole in batches:
        for b in (whole.slice(k, 1000) for k in range(0, len(whole), 1000)):
            for kind, place, blob in zip(*(c.to_pylist() for c in b.columns)):
                if place != name and held:
                    yield name, held
                    held = []
                name = place
                held.append((kind, blob))
    if held:
        yield name, held
    give_back()


def _packed_sets(docs: DataFrame, places: int) -> DataFrame:
    """Per block of texts and place: the documents (id, n, digest) by set, and the shingles by their hashes as number
    of sets, keys, counts, then 40 bits of each shingle. A block holds a set once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, texts in byte_rows(batches, 1 << 20):
            sets = shingle_sets([t.translate(LOWER) for t in texts], WIDTH)
            rows = np.zeros(len(ids), DOC)
            rows["doc_id"], rows["known"] = [i or 0 for i in ids], [i is not None for i in ids]
            rows["n"] = list(map(len, sets))
            rows["digest"] = np.frombuffer(b"".join(map(_digest, sets)), "V16")
            keys = rows["digest"].copy().view("<i8")[::2]
            home = np.mod(keys, places)
            order = np.argsort(home, kind="stable")
            begins, ends = _runs(home[order])
            blobs = [rows[order[a:b]].tobytes() for a, b in zip(begins.tolist(), ends.tolist())]
            yield _packed_rows(DOCUMENTS, home[order][begins], blobs)
            once = np.sort(np.unique(rows["digest"].copy().view("S16"), return_index=True)[1])
            once = once[rows["n"][once] > 0]
            if not len(once):
                continue
            tokens = np.concatenate([sets[k] for k in once])
            owner = np.repeat(np.arange(len(once), dtype=np.int32), rows["n"][once])
            place = (tokens % U(places)).astype(np.int32)
            order = np.argsort(place.astype(np.int16) if places < 1 << 15 else place, kind="stable")
            tokens, owner, place = tokens[order], owner[order], place[order]
            high, low = (tokens >> U(32)).astype(np.uint32), ((tokens >> U(24)) & U(255)).astype(np.uint8)
            keys = keys[once]
            begins, ends = _runs(place)
            blobs = []
            for a, b in zip(begins.tolist(), ends.tolist()):
                first, stop = _runs(owner[a:b])
                blobs.append(
                    np.int32(len(first)).tobytes() + keys[owner[a:b][first]].tobytes() + (stop - first).astype(np.int32).tobytes() + high[a:b].tobytes() + low[a:b].tobytes()
                )
            yield _packed_rows(BY_SHINGLE, place[begins], blobs)

    return id_and_text(docs).mapInArrow(run, PACKED)


def _unpack(place: int, blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    n = int(np.frombuffer(blob, np.int32, 1)[0])
    keys = np.frombuffer(blob, np.int64, n, 4)
    counts = np.frombuffer(blob, np.int32, n, 4 + 8 * n)
    m = int(counts.sum())
    high = np.frombuffer(blob, np.uint32, m, 4 + 12 * n).astype(np.int64)
    low = np.frombuffer(blob, np.uint8, m, 4 + 12 * n + 4 * m)
    return np.repeat(keys, counts), ((high << 8) | low) + np.int64(place << 40)


def _repeated(places: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Passes documents on; of a place's shingles, sends those that two different sets hold, with their
        frequencies, packed by the home of their sets: 8 bytes of key, 8 of shingle, 2 of frequency."""
        for place, held in _by_place(batches):
            docs = [blob for kind, blob in held if kind == DOCUMENTS]
            if docs:
                yield _packed_rows(DOCUMENTS, np.array([place]), [b"".join(docs)])
            packed = [blob for kind, blob in held if kind == BY_SHINGLE]
            held.clear()
            if not packed:
                continue
            k, t = (np.concatenate(x) for x in zip(*(_unpack(place, blob) for blob in packed)))
            packed.clear()
            order = np.lexsort((k, t))
            k, t = k[order], t[order]
            new = np.ones(len(t), bool)
            new[1:] = (t[1:] != t[:-1]) | (k[1:] != k[:-1])
            k, t = k[new], t[new]
            begins, ends = _runs(t)
            f = np.repeat(ends - begins, ends - begins)
            k, t, f = k[f > 1], t[f > 1], np.minimum(f[f > 1], 65_535).astype(np.uint16)
            home = np.mod(k, places)
            order = np.argsort(home, kind="stable")
            k, t, f, home = k[order], t[order], f[order], home[order]
            begins, ends = _runs(home)
            for at in range(0, len(begins), 1000):  # the places of sets are many, their blobs small
                some = list(zip(begins[at : at + 1000].tolist(), ends[at : at + 1000].tolist()))
                yield _packed_rows(BY_SET, home[begins[at : at + 1000]], [k[a:b].tobytes() + t[a:b].tobytes() + f[a:b].tobytes() for a, b in some])

    return run


def _prefixes(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A row for each document, and one with its prefix for each set that may link with another."""
        for _, held in _by_place(batches):
            docs = np.frombuffer(b"".join(blob for kind, blob in held if kind == DOCUMENTS), DOC)
            keys = docs["digest"].copy().view("<i8")[::2]
            for a in range(0, len(docs), 10_000):
                some = docs[a : a + 10_000]
                ids = pa.array(some["doc_id"].copy(), pa.int64(), mask=some["known"] == 0)
                digests = pa.array([x.tobytes() for x in some["digest"]], pa.binary())
                yield _stage_rows(ids, pa.array(some["n"].copy()), digests, pa.array(keys[a : a + 10_000]), pa.nulls(len(some), pa.list_(pa.int64())))
            packed = [(blob, len(blob) // 18) for kind, blob in held if kind == BY_SET]
            held.clear()
            if not packed:
                continue
            k, t = (np.concatenate([np.frombuffer(blob, np.int64, n, at * n) for blob, n in packed]) for at in (0, 8))
            f = np.concatenate([np.frombuffer(blob, np.uint16, n, 16 * n) for blob, n in packed])
            packed.clear()
            order = np.lexsort((t, f, k))  # a frequency of 65,535 and more counts as that: any order common to all will do
            k, t = k[order], t[order]
            begins, ends = _runs(k)
            by_key = np.lexsort((docs["n"], keys))
            size = docs["n"][by_key][np.searchsorted(keys[by_key], k[begins])]  # the smallest, if sets share a key by chance
            largest = docs["n"][by_key][np.searchsorted(keys[by_key], k[begins], side="right") - 1]
            there, least = ends - begins, -(-percent * size // 100)
            length = np.where(size == largest, there - least + 1, there)
            good = there >= least
            begins, length, names = begins[good], length[good], k[begins[good]]
            for a in range(0, len(begins), 2000):
                starts, sizes = begins[a : a + 2000], length[a : a + 2000]
                edges = np.cumsum(np.append(0, sizes))
                values = t[np.repeat(starts - edges[:-1], sizes) + np.arange(edges[-1])]
                lists = pa.ListArray.from_arrays(pa.array(edges, pa.int32()), pa.array(values))
                none = pa.nulls(len(starts), pa.int64())
                yield _stage_rows(none, none, pa.nulls(len(starts), pa.binary()), pa.array(names[a : a + 2000]), lists)

    return run


def _stage_rows(*columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(list(columns), names=["doc_id", "n", "digest", "set_key", "tokens"])


def _pools(percent: int):
    """Searches each pool of a task's rows (pool, class_id, tokens), which come sorted by pool and class_id."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, reps, sets = None, [], []

        def search():
            roots = pool_components(sets, percent)
            return pa.RecordBatch.from_arrays([pa.array(reps, pa.int64()), pa.array([reps[r] for r in roots], pa.int64())], names=["rep", "root"])

        for b in batches:
            for k, (pool, rep) in enumerate(zip(b.column(0).to_pylist(), b.column(1).to_pylist())):
                if pool != name and reps:
                    yield search()
                    reps, sets = [], []
                name, mine = pool, b.column(2)[k].values.to_numpy().copy()
                if not reps or reps[-1] != rep or not np.array_equal(sets[-1], mine):  # a repeated row is one set
                    reps.append(rep)
                    sets.append(mine)
        if reps:
            yield search()
        give_back()

    return run


def _searched(sets: DataFrame, tasks: int, percent: int) -> DataFrame:
    """(rep, root) of sets (pool, class_id, tokens)."""
    dealt = sets.select("pool", "class_id", "tokens").repartition(tasks, "pool").sortWithinPartitions("pool", "class_id")
    return dealt.mapInArrow(_pools(percent), "rep long, root long")


def _sets_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Shingles of the rows (pool, class_id, digest, text) whose text has the digest."""
    for whole in batches:
        for b in (whole.slice(k, 200) for k in range(0, len(whole), 200)):
            sets = shingle_sets([t.translate(LOWER) for t in b.column(3).cast(pa.binary()).to_pylist()], WIDTH)
            mine = pa.array([_digest(s) == d for s, d in zip(sets, b.column(2).to_pylist())], pa.bool_())
            lists = pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, sets)]), pa.int32()), pa.array(np.concatenate(sets).view(np.int64)))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), lists], names=["pool", "class_id", "tokens"]).filter(mine)


def _block(n: Column, pool_sets: int, seed: int) -> Column:
    """A set's block among as many as hold pool_sets of n sets each."""
    return F.pmod(F.xxhash64("class_id", F.lit(seed)), F.ceil(n / pool_sets))


def _in_pool(*parts) -> Column:
    return F.concat_ws("/", *[F.col(p) if isinstance(p, str) else p for p in parts])


def _split_links(sets: DataFrame, pool_sets: int, percent: int, tasks: int) -> DataFrame:
    """(rep, root) of pools of any size, from written rows (pool, members, class_id, tokens).

    Blocks of a pool are searched each for itself, then the roots found. What one component alone holds then joins
    nothing new: a set that has fewer than its least overlap in shingles that several components hold is done, so a
    pool of near copies costs what its blocks cost. The sets that are left are searched in pairs of blocks.
    """
    large = sets.where(F.col("members") > pool_sets)
    inside = sets.withColumn("pool", _in_pool("pool", _block(F.col("members"), pool_sets, 1).cast("string")))
    blocks = written(_searched(inside, tasks, percent), "ngram-blocks")
    roots = large.join(blocks.where("rep = root").select(F.col("rep").alias("class_id")), "class_id", "left_semi")
    n_roots = roots.groupBy("pool").agg(F.count("*").alias("n_roots"))
    again = roots.join(n_roots, "pool").withColumn("pool", _in_pool("pool", _block(F.col("n_roots"), pool_sets, 2).cast("string")))
    links = written(_searched(again, tasks, percent), "ngram-roots")
    upper = links.select(F.col("rep").alias("root"), F.col("root").alias("upper"))
    labels = blocks.join(upper, "root", "left").select(F.col("rep").alias("class_id"), F.coalesce("upper", "root").alias("component"))
    known = large.join(labels, "class_id")
    salt = F.pmod(F.xxhash64("class_id"), F.lit(SALTS)).cast("int").alias("salt")
    tokens = known.select("pool", "class_id", "component", salt, F.explode("tokens").alias("token"))
    mixed = tokens.groupBy("pool", "token").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high")
    mixed = mixed.select("pool", "token", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    held = tokens.join(mixed, ["pool", "token", "salt"]).groupBy("pool", "class_id").agg(F.count("*").alias("held"))
    rest = known.join(held, ["pool", "class_id"]).where(F.col("held") >= F.ceil(F.lit(percent) * F.size("tokens") / 100))
    rest = written(rest.select("pool", "class_id", "tokens"), "ngram-rest")
    left = rest.groupBy("pool").agg(F.count("*").alias("n"))
    mine, n_blocks = _block(F.col("n"), pool_sets, 3), F.ceil(F.col("n") / pool_sets)
    pairs = F.transform(F.sequence(F.lit(0), n_blocks - 1), lambda o: F.concat_ws("-", F.least(mine, o).cast("string"), F.greatest(mine, o).cast("string")))
    dealt = rest.join(left, "pool").withColumn("pair", F.explode(pairs)).withColumn("pool", _in_pool("pool", "pair"))
    found = written(blocks.unionByName(links).unionByName(_searched(dealt, tasks, percent)), "ngram-links")
    discard(rest, blocks, links)
    return found


def jaccard_components(docs: DataFrame, percent: int = SIMILARITY, pool_sets: int = 2_000, max_broadcast_ids: int = 100_000) -> DataFrame:
    """One row per document: doc_id, n_shingles, class_id (smallest doc_id with the same set), component_id."""
    spark = docs.sparkSession
    tasks = buckets_for(spark)
    places = 2 * tasks
    counted = _dealt(_packed_sets(docs, places), tasks).mapInArrow(_repeated(places), PACKED)
    stage = written(_dealt(counted, tasks).mapInArrow(_prefixes(percent), STAGE), "ngram-stage")
    meta = stage.where("digest IS NOT NULL").select("doc_id", "n", "digest", "set_key")
    postings = stage.where("digest IS NULL").select("set_key", F.explode("tokens").alias("token"))
    pools = components(postings, "set_key", "token", "ngram-pools", smallest=False)
    classes = meta.where("n > 0").groupBy("digest").agg(F.min("doc_id").alias("class_id"), F.min("set_key").alias("node"))
    wanted = written(classes.join(pools, "node").select("class_id", "digest", F.col("component").alias("pool")), "ngram-wanted")
    sizes = wanted.groupBy("pool").agg(F.count("*").alias("members")).where("members > 1")
    split = sizes.where(F.col("members") > pool_sets).limit(1).count() > 0
    few = wanted.limit(max_broadcast_ids + 1).count() <= max_broadcast_ids
    wanted_in = wanted.join(sizes, "pool").select("class_id", "digest", F.col("pool").cast("string").alias("pool"), "members")
    texts = id_and_text(docs)
    rows = texts.join(F.broadcast(wanted_in) if few else wanted_in, texts["doc_id"] == wanted_in["class_id"])
    sets = rows.select("pool", "class_id", "digest", "text").mapInArrow(_sets_of, "pool string, class_id long, tokens array<long>")
    if split:
        sets = written(sets, "ngram-sets")
        sized = sets.join(sizes.select(F.col("pool").cast("string").alias("pool"), "members"), "pool")
        links = _split_links(sized, pool_sets, percent, tasks)
        discard(sets)
    else:
        links = written(_searched(sets, tasks, percent), "ngram-links")
    several = split or links.groupBy("rep").count().where("count > 1").limit(1).count() > 0  # an id with several texts
    joined = components(links, "rep", "root", "ngram-split") if several else links.select(F.col("rep").alias("node"), F.col("root").alias("component"))
    discard(pools, wanted)
    known = meta.join(classes.drop("node"), "digest", "left").join(joined.withColumnRenamed("node", "class_id"), "class_id", "left")
    return known.select(
        "doc_id",
        F.col("n").alias("n_shingles"),
        F.when(F.col("n") > 0, F.col("class_id")).otherwise(F.col("doc_id")).alias("class_id"),
        F.when(F.col("n") > 0, F.coalesce("component", "class_id")).otherwise(F.col("doc_id")).alias("component_id"),
    )
