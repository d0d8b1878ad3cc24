"""SimHash near-duplicates: byte-position inverted index with count filtering.

A fingerprint of 64 bits is eight positional bytes. Two fingerprints that differ in at most ``d`` bits share at least
``8 - d`` of them. Posting lists are keyed by several positions at once, chosen so that every set of that guaranteed
size holds one of the keys: a pair that can pass meets in a list, and no list of a single byte, which would hold a fixed
share of the corpus, is ever paired up. Inside a list the shared positional bytes of each pair are tallied, pairs under
the guaranteed minimum are left out, and the rest are verified by their differing bits.
"""

from __future__ import annotations

from itertools import combinations, repeat

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from density_release.llm.common import columns_of, components, discard, group_batches, long_ids, map_batches, materialize, maybe_in, table

BITS, BYTES, SEED = 64, 8, 42
#: Lists over this size get keys of more positions; rows that one grouped task takes.
HOT_LIST, SHARD_ROWS = 200_000, 60_000
#: Lists up to this size are compared within blocks; larger ones are probed by bit flips.
BLOCK_LIST = 20_000


def shingle_hashes(text: str | None, words: int, distinct: bool = False) -> np.ndarray:
    """XXH64 (seed 42) of the text's word shingles, A-Z lower-cased; under ``words`` words the whole sequence is one."""
    w = (text or "").encode("utf-8").lower().split()
    if not w:
        return np.zeros(0, np.uint64)
    runs = map(b" ".join, zip(*(w[i:] for i in range(words)))) if len(w) >= words else [b" ".join(w)]
    h = np.fromiter(map(xxhash.xxh64_intdigest, runs, repeat(SEED)), np.uint64)
    return np.unique(h) if distinct else h


def bit_counts(h: np.ndarray) -> np.ndarray:
    """How many of the hashes have each of the 64 bits, highest bit first."""
    total = np.zeros(BITS, np.int64)
    for at in range(0, len(h), 1 << 16):
        part = h[at : at + (1 << 16)].astype(">u8").view(np.uint8).reshape(-1, BYTES)
        total += np.unpackbits(part, axis=1).sum(axis=0, dtype=np.int64)
    return total


def fingerprint(h: np.ndarray) -> int:
    """A bit is 1 if it is set in over half of the hashes; of no hashes, zero."""
    return int.from_bytes(np.packbits(2 * bit_counts(h) > len(h)).tobytes(), "big")


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, words: int = 3) -> DataFrame:
    """``doc_id, fp`` of ``docs(doc_id, text)``; fp is the fingerprint as a signed long. Null text has no words."""

    def step(batch):
        known: dict = {}
        out = []
        for doc_id, text in zip(batch["doc_id"], batch["text"]):
            if text not in known:
                known[text] = signed(fingerprint(shingle_hashes(text, words)))
            out.append((doc_id, known[text]))
        return columns_of(out, ("doc_id", "fp"))

    return map_batches(docs.select("doc_id", "text"), lambda: step, f"doc_id {dict(docs.dtypes)['doc_id']}, fp long")


def covering_keys(shared: int, size: int) -> list[tuple[int, ...]]:
    """Sets of ``size`` positions such that any ``shared`` of the eight hold one.

    Positions are dealt into as many parts as ``shared`` needs for one part to get ``size`` of them; all subsets of each part.
    """
    parts = max(1, (shared - 1) // (size - 1)) if size > 1 else BYTES
    groups = [range(BYTES)[i::parts] for i in range(parts)]
    return [c for g in groups for c in combinations(g, min(size, len(g)))]


def masks(keys: list[tuple[int, ...]]) -> list[int]:
    return [signed(sum(0xFF << (8 * p) for p in key)) for key in keys]


def key_size(n: float) -> int:
    """Positions of a key for a corpus of ``n`` fingerprints: a few pairs by chance for each fingerprint and key at most."""
    return 3 if n <= 1 << 26 else 5


class Forest:
    """Union-find over local indexes, keeping the spanning edges."""

    def __init__(self, n: int):
        self.up = list(range(n))
        self.edges: list[tuple[int, int]] = []

    def root(self, x: int) -> int:
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def join(self, a: int, b: int) -> None:
        x, y = self.root(a), self.root(b)
        if x != y:
            self.up[max(x, y)] = min(x, y)
            self.edges.append((a, b))


def _verified(a: np.ndarray, b: np.ndarray, most: int) -> np.ndarray:
    """Which pairs of fingerprints reach the guaranteed tally of shared bytes and differ in at most ``most`` bits."""
    x = a ^ b
    keep = shared_bytes(x) >= BYTES - most
    keep[keep] = np.bitwise_count(x[keep]) <= most
    return keep


def shared_bytes(x: np.ndarray) -> np.ndarray:
    """How many positional bytes two fingerprints share, from their differing bits."""
    x = x | (x >> np.uint64(4))
    x |= x >> np.uint64(2)
    x |= x >> np.uint64(1)
    return BYTES - np.bitwise_count(x & np.uint64(0x0101010101010101))


def _flips(bits: list[int], most: int) -> np.ndarray:
    return np.array([sum(1 << i for i in c) for n in range(1, most + 1) for c in combinations(bits, n)], np.uint64)


def link_list(fp: np.ndarray, at: np.ndarray, forest: Forest, most: int, fixed: tuple[int, ...]) -> None:
    """Link the members ``at`` of one posting list whose key fixes the byte positions ``fixed``.

    Small lists: all pairs, in blocks of rows. Large ones: their own lists over the other positions, then, when few bits are
    free, every flip of up to ``most`` free bits is looked up by binary search. Both are exact and keep spanning edges only.
    """
    if len(at) <= BLOCK_LIST:
        x = fp[at]
        for i in range(0, len(at), 512):
            own = x[i : i + 512]
            p, q = np.nonzero(shared_bytes(own[:, None] ^ x[None, i:]) >= BYTES - most)  # pairs under the tally end here
            keep = p < q
            p, q = p[keep], q[keep]
            keep = np.bitwise_count(own[p] ^ x[i + q]) <= most
            for a, b in zip(p[keep].tolist(), q[keep].tolist()):
                forest.join(int(at[i + a]), int(at[i + b]))
        return
    free = [p for p in range(BYTES) if p not in fixed]
    need = BYTES - most - len(fixed)
    if need > 0:
        for more in combinations(free, need):
            key = fp[at] & np.uint64(sum(0xFF << (8 * p) for p in more))
            order = np.argsort(key, kind="stable")
            cuts = np.flatnonzero(np.diff(key[order])) + 1
            for part in np.split(order, cuts):
                if len(part) > 1:
                    link_list(fp, at[part], forest, most, (*fixed, *more))
        return
    order = at[np.argsort(fp[at], kind="stable")]
    x = fp[order]
    for flip in _flips([8 * p + i for p in free for i in range(8)], most):
        y = x ^ flip
        hit = np.minimum(np.searchsorted(x, y), len(x) - 1)
        for i in np.flatnonzero((x[hit] == y) & (x < y)).tolist():
            forest.join(int(order[i]), int(order[hit[i]]))


def _linker(most: int):
    def step(t):
        fp = t["fp"].to_numpy().view(np.uint64)
        rep, mask = t["rep"].to_numpy(), t["mask"].to_numpy().view(np.uint64)
        key = fp & mask
        order = np.lexsort((fp, key, mask))
        same = (np.diff(key[order]) == 0) & (np.diff(mask[order]) == 0)
        ends = np.flatnonzero(np.concatenate((~same, [True]))) + 1
        starts = np.concatenate(([0], ends[:-1]))
        sizes = ends - starts
        forest = Forest(len(fp))
        run_end = np.repeat(ends, sizes)
        small = np.repeat(sizes <= 64, sizes)
        for lag in range(1, int(sizes[sizes <= 64].max(initial=1))):
            i = np.flatnonzero(small & (np.arange(len(fp)) + lag < run_end))
            if not len(i):
                break
            a, b = order[i], order[i + lag]
            keep = _verified(fp[a], fp[b], most)
            for p, q in zip(a[keep].tolist(), b[keep].tolist()):
                forest.join(p, q)
        for k in np.flatnonzero(sizes > 64).tolist():
            at = order[starts[k] : ends[k]]
            bits = int(mask[at[0]])
            link_list(fp, at, forest, most, tuple(p for p in range(BYTES) if bits >> (8 * p) & 0xFF))
        a, b = (np.array(x, np.int64) for x in (zip(*forest.edges) if forest.edges else ((), ())))
        return {"a": rep[a], "b": rep[b]}

    return step


def links(classes: DataFrame, most: int = 3) -> DataFrame:
    """Spanning edges ``(a, b)`` of the link graph over ``classes(fp, rep)``, one row for each distinct fingerprint."""
    n = classes.count()
    size = min(key_size(n), BYTES - most)
    keyed = classes.withColumn("mask", F.explode(F.array(*map(F.lit, masks(covering_keys(BYTES - most, size)))))).withColumn("key", F.col("fp").bitwiseAND(F.col("mask")))
    if size < BYTES - most:  # lists that hold too many rows for a task are keyed by all the bytes a pair must share
        hot = materialize(keyed.groupBy("mask", "key").count().where(F.col("count") > HOT_LIST).select("mask", "key"), "hot-lists")
        if hot.head(1):
            finer = masks(list(combinations(range(BYTES), BYTES - most)))
            inner = keyed.join(hot, ["mask", "key"], "left_semi").select("fp", "rep").distinct().withColumn("mask", F.explode(F.array(*map(F.lit, finer))))
            keyed = keyed.join(hot, ["mask", "key"], "left_anti").select("fp", "rep", "mask").unionByName(inner).withColumn("key", F.col("fp").bitwiseAND(F.col("mask")))
    shards = max(1, -(-n * len(covering_keys(BYTES - most, size)) // SHARD_ROWS))
    dealt = keyed.select("fp", "rep", "mask", F.pmod(F.xxhash64("mask", "key"), F.lit(shards)).alias("shard"))
    return group_batches(dealt, "shard", _linker(most), "a long, b long")


def near_duplicates(docs: DataFrame, words: int = 3, most: int = 3) -> DataFrame:
    """``doc_id, fp, component_id`` of every row of ``docs(doc_id, text)``.

    Documents whose fingerprints differ in at most ``most`` bits are linked; ``component_id`` is the smallest ``doc_id``
    reachable; it must be a whole number. Null and empty texts have fingerprint zero. A null ``doc_id`` never names a component but is placed in one by
    its fingerprint. Repeated rows stay repeated; equal fingerprints are one class and cost one row of the index.
    """
    long_ids(docs, "doc_id")
    prints = materialize(fingerprints(docs, words), "fingerprints")
    classes = materialize(prints.groupBy("fp").agg(F.min("doc_id").alias("rep")), "classes")
    found = components(links(classes.where("rep IS NOT NULL"), most))
    ids = classes.join(found, classes["rep"] == found["node"], "left").select("fp", F.coalesce("component", "rep").alias("component_id"))
    return prints.join(ids, "fp").select("doc_id", "fp", "component_id")


#: Near copies by similarity: words of a sketch, bits of it that surely and possibly close sets differ in, shingles from which it is used.
SKETCH_WORDS, SURE_BITS, SKETCH_BITS, SKETCHED = 2, 24, 48, 65
#: One text in so many is looked at for common shingles; those in over this share of them come last in the order of shingles.
SAMPLED, COMMON_SHARE, COMMON_LEAST = 64, 0.002, 4
EPS = 1e-9


def mix64(h: np.ndarray, k: int) -> np.ndarray:
    """The k-th further 64-bit hash of each hash."""
    with np.errstate(over="ignore"):
        x = h + np.uint64((0x9E3779B97F4A7C15 * (k + 1)) % (1 << 64))
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def prefix_of(h: np.ndarray, similarity: float, common: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The first shingles of a set, common ones last, of which any other set of at least this similarity has one among its own first.

    ``common`` is sorted; the order of shingles has to be the same for all sets but is otherwise free.
    """
    rank = np.zeros(len(h), np.int64)
    if len(common):
        at = np.minimum(np.searchsorted(common, h), len(common) - 1)
        rank = np.where(common[at] == h, counts[at], 0)
    return h[np.lexsort((h, rank))][: len(h) - int(np.ceil(similarity * len(h) - EPS)) + 1] if len(h) else h


def _candidates(similarity: float, every: bool):
    """Pairs of members of a list that may be similar enough.

    Each member with the first by id that is surely close by sketch, or else that may be: a pair a member at most. Or, with
    ``every``, all pairs whose members are not joined already (column ``joined``).
    """

    def step(t):
        order = np.lexsort((t["rep"].to_numpy(), t["key"].to_numpy()))
        k, d, n, at, s, z, group = (t[c].to_numpy()[order] for c in ("key", "rep", "n", "at", "s0", "s1", "joined"))
        s, z = s.view(np.uint64), z.view(np.uint64)

        def close(i, j, bits):
            """Whether sizes, shingles left behind this one and sketches of ``i`` and ``j`` allow the similarity."""
            low, total = np.minimum(n[i], n[j]), n[i].astype(np.int64) + n[j]
            keep = (low >= similarity * (total - low) - EPS) & (np.minimum(n[i] - at[i], n[j] - at[j]) >= similarity / (1 + similarity) * total - EPS)
            near = np.bitwise_count(s[i] ^ s[j]).astype(np.int64) + np.bitwise_count(z[i] ^ z[j]) <= bits
            keep &= near if bits < SKETCH_BITS else near | (low < SKETCHED)
            return keep & (group[i] != group[j]) if every else keep

        ends = np.flatnonzero(np.concatenate((k[1:] != k[:-1], [True]))) + 1
        starts = np.concatenate(([0], ends[:-1]))
        sizes = ends - starts
        first, pairs = np.full(len(k), -1, np.int64), [np.zeros((2, 0), np.int64)]
        place = np.arange(len(k)) - np.repeat(starts, sizes)
        place[np.repeat(sizes > 64, sizes)] = -1
        for bits in (SKETCH_BITS,) if every else (SURE_BITS, SKETCH_BITS):
            for lag in range(int(sizes[sizes <= 64].max(initial=1)) - 1, 0, -1):  # the farthest first: the smallest id
                i = np.flatnonzero((place >= lag) & (first < 0))
                i = i[close(i, i - lag, bits)]
                if every:
                    pairs.append(np.stack((d[i - lag], d[i])))
                else:
                    first[i] = i - lag
        for r in np.flatnonzero(sizes > 64).tolist():
            if every and (group[starts[r] : ends[r]] == group[starts[r]]).all():
                continue
            for bits in (SKETCH_BITS,) if every else (SURE_BITS, SKETCH_BITS):
                open_ = np.arange(starts[r], ends[r])
                open_ = open_[first[open_] < 0]
                for leader in range(starts[r], ends[r] - 1):
                    open_ = open_[open_ > leader]
                    if not len(open_):
                        break
                    hit = close(open_, np.full(len(open_), leader), bits)
                    if every:
                        pairs.append(np.stack((np.full(int(hit.sum()), d[leader]), d[open_[hit]])))
                    else:
                        first[open_[hit]] = leader
                        open_ = open_[~hit]
        some = np.flatnonzero(first >= 0)
        found = np.unique(np.concatenate([*pairs, np.stack((d[first[some]], d[some]))], axis=1), axis=1)
        return {"a": found[0], "b": found[1]}

    return step


def common_shingles(docs: DataFrame, words: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that many of a sample of the different texts have, sorted, and how many: some hundred times the shingles of a text at most."""

    def step(batch):
        sets = [shingle_hashes(text, words, distinct=True) for text in batch["text"]]
        return {"shingles": [xxhash.xxh128_digest(h.tobytes()) for h in sets], "own": [h.view(np.int64).tolist() for h in sets]}

    some = docs.select("text").where(F.pmod(F.xxhash64("text"), F.lit(SAMPLED)) == 0)
    sets = materialize(map_batches(some, lambda: step, "shingles binary, own array<long>").dropDuplicates(["shingles"]), "sampled-sets")
    least = max(COMMON_LEAST, COMMON_SHARE * sets.count())
    rows = sets.select(F.explode("own").alias("h")).groupBy("h").count().where(F.col("count") >= least).collect()
    discard(sets)
    common, counts = np.array([r["h"] for r in rows], np.int64).view(np.uint64), np.array([r["count"] for r in rows], np.int64)
    order = np.argsort(common)
    return common[order], counts[order]


def sketch_of(h: np.ndarray) -> list[int]:
    """Sketch words of a set of shingles as signed longs; the first is its fingerprint."""
    return [signed(fingerprint(mix64(h, k) if k else h)) for k in range(SKETCH_WORDS)]


def index_pairs(classes: DataFrame, most: int = 3) -> DataFrame:
    """Pairs ``(a, b)``, a < b, that span the link graph over ``classes(fp, rep)``, whose fingerprints may repeat.

    Each class is paired with the first of its fingerprint; different fingerprints that differ in at most ``most`` bits
    meet in the lists of ``links``, by positional bytes, the tally of shared ones and the count of differing bits.
    """
    members = classes.select("fp", F.col("rep").cast("long").alias("rep"))
    prints = materialize(members.groupBy("fp").agg(F.min("rep").alias("rep")), "fingerprint-classes")
    same = members.join(prints.withColumnRenamed("rep", "first"), "fp").where("first < rep").select(F.col("first").alias("a"), F.col("rep").alias("b"))
    near = links(prints, most).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    out = materialize(same.unionByName(near).distinct(), "index-pairs")
    discard(prints)
    return out


def near_copies(docs: DataFrame, words: int = 5, similarity: float = 0.8, most: int = 3) -> DataFrame:
    """``doc_id, component_id`` of every row of ``docs(doc_id, text)``, linked by Jaccard similarity of word shingles.

    Texts of one set of shingles are a class. Classes whose fingerprints differ in at most ``most`` bits are paired by the
    byte-position index with its count filter, and these pairs are verified by the Jaccard similarity of the whole sets.
    The fingerprints of less similar sets differ in more bits than the index can promise to find, so an exact way takes the
    rest. Two sets of at least ``similarity`` share one of their first shingles in any
    common order, if each gives as many as it may lack and one more: these key the lists, whatever the sizes of sets and
    corpus, so that no such pair is parted. In a list each member that the index has not paired with one of a smaller id is
    first linked to one other, and these links are verified too. Then all pairs of the lists that verified links have not
    joined are verified. Sets of ``SKETCHED`` shingles or more are held apart beforehand if their sketches of 128 bits differ in over
    ``SKETCH_BITS``; about 20 differ at a similarity of 0.8. Null and empty texts are one class; a null ``doc_id`` names no
    component.
    """
    long_ids(docs, "doc_id")
    shared = docs.sparkSession.sparkContext.broadcast(common_shingles(docs, words))

    def step(batch):
        known: dict = {}
        rows = []
        for doc_id, text in zip(batch["doc_id"], batch["text"]):
            if text not in known:
                h = shingle_hashes(text, words, distinct=True)
                known[text] = (xxhash.xxh128_digest(h.tobytes()), len(h), prefix_of(h, similarity, *shared.value).tobytes(), *sketch_of(h))
            rows.append((doc_id, *known[text]))
        return columns_of(rows, ("doc_id", "shingles", "n", "first", "s0", "s1"))

    kind = dict(docs.dtypes)["doc_id"]
    prints = materialize(map_batches(docs.select("doc_id", "text"), lambda: step, f"doc_id {kind}, shingles binary, n int, first binary, s0 long, s1 long"), "prints")
    merged = [F.min(c).alias(c) for c in ("n", "first", "s0", "s1")]
    classes = materialize(prints.groupBy("shingles").agg(F.min("doc_id").alias("rep"), *merged).where("rep IS NOT NULL"), "print-classes")
    shards = max(1, int(classes.agg(F.sum(F.length("first") / 8)).first()[0] or 0) // 200_000)
    names = ("rep", "n", "s0", "s1", "joined")

    def key_rows(batch):
        tokens = [np.frombuffer(x, np.int64) for x in batch["first"]]
        sizes = [len(x) for x in tokens]
        out = {c: np.repeat(np.array(batch[c], np.int32 if c == "n" else np.int64), sizes) for c in names}
        return {**out, "key": np.concatenate([np.zeros(0, np.int64), *tokens]), "at": np.concatenate([np.zeros(0, np.int32), *(np.arange(x, dtype=np.int32) for x in sizes)])}

    def candidates(members: DataFrame, every: bool) -> DataFrame:
        keyed = map_batches(members.select("first", *names), lambda: key_rows, "key long, at int, rep long, n int, s0 long, s1 long, joined long")
        dealt = keyed.withColumn("shard", F.pmod(F.xxhash64("key"), F.lit(shards)))
        return group_batches(dealt, "shard", _candidates(similarity, every), "a long, b long").distinct()

    def shingle_sets(batch):
        rows = []
        for doc_id, text in zip(batch["doc_id"], batch["text"]):
            h = shingle_hashes(text, words, distinct=True).tobytes()
            rows.append((doc_id, xxhash.xxh128_digest(h), h))
        return columns_of(rows, ("rep", "shingles", "own"))

    def verify(batch):
        keep = []
        for i, (x, y) in enumerate(zip(batch["xa"], batch["xb"])):
            both = len(np.intersect1d(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64), assume_unique=True))
            if both >= similarity * ((len(x) + len(y)) // 8 - both):
                keep.append(i)
        return {c: [batch[c][i] for i in keep] for c in ("a", "b")}

    def verified(near: DataFrame) -> DataFrame:
        nodes = materialize(near.select(F.col("a").alias("doc_id")).union(near.select("b")).distinct(), "near-nodes")
        held = maybe_in(nodes, "doc_id")
        # dealt anew in between, so that a task needs one worker at a time; about the copies' texts move
        wanted = docs.select("doc_id", "text").where(held(F.col("doc_id"))).repartition("doc_id")
        sets = map_batches(wanted, lambda: shingle_sets, "rep long, shingles binary, own binary")
        sets = sets.join(nodes.withColumnRenamed("doc_id", "rep"), "rep", "left_semi").join(classes.select("rep", "shingles"), ["rep", "shingles"], "left_semi").dropDuplicates(["rep"])
        sets = materialize(sets.select("rep", "own"), "shingle-sets")
        joined = near.join(sets.select(F.col("rep").alias("a"), F.col("own").alias("xa")), "a").join(sets.select(F.col("rep").alias("b"), F.col("own").alias("xb")), "b")
        out = materialize(map_batches(joined.select("a", "b", "xa", "xb"), lambda: verify, "a long, b long"), "near-links")
        for done in (nodes, sets):
            discard(done)
        return out

    indexed = index_pairs(classes.select(F.col("s0").alias("fp"), "rep"), most)
    first = classes.join(indexed.select(F.col("b").alias("rep")).distinct(), "rep", "left_anti").withColumn("joined", F.col("rep").cast("long"))
    tried = materialize(indexed.unionByName(candidates(first, False)).distinct(), "near-pairs")
    links_ = verified(tried)
    found = components(links_)
    members = classes.join(found, classes["rep"] == found["node"], "left").withColumn("joined", F.coalesce("component", "rep").cast("long"))
    rest = materialize(candidates(members, True).join(tried, ["a", "b"], "left_anti"), "rest-pairs")
    if rest.head(1):
        found = components(links_.unionByName(verified(rest)))
    ids = classes.join(found, classes["rep"] == found["node"], "left").select("shingles", F.coalesce("component", "rep").alias("component_id"))
    out = materialize(prints.join(ids, "shingles", "left").select("doc_id", "component_id"), "near-copies")
    for done in (prints, classes, indexed, tried, links_, rest):
        discard(done)
    return out


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


QUERIES = {"op7_simhash": op7_simhash}
