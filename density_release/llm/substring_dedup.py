"""Substring dedup: prefix-partitioned suffix trees over words.

Documents are read into shards of bounded size. A shard lists its distinct windows of ``window`` words, which are the
suffixes of its texts cut at the depth that matters: a repeat of at least that many words is a chain of such windows.

1. Leaves without a twin go first. Every shard sends its sorted window fingerprints, a few bytes each, to range buckets; a
   bucket answers with one bit for each. A window no other shard has cannot lie under a deep node that spans shards.
2. The other suffixes are split by variable-length prefixes: a prefix of few words, and one word more while the prefix is
   frequent, down to the whole window, so no group outgrows a task. Each group builds its subtree from sorted suffixes and
   their common prefixes; its deep internal nodes, at the depth of a window, are the repeats, and each node knows the
   smallest document below it. Every shard gets one bit for each suffix: whether a smaller document has it.
3. Each shard marks the words that lie in a repeated window of a smaller document and rewrites or digests its texts.

Shards, fingerprints and answers are written tables in the shared folder. Word codes are 32-bit and an edge's deep rest is a
64-bit fingerprint, so two different windows are taken for one with a chance of about 2**-64 for each pair that meets.
"""

from __future__ import annotations

import gc
import hashlib
import math
import uuid
from types import SimpleNamespace

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from density_release.llm.common import ROWS_AT_ONCE, discard, group_batches, long_ids, materialize, small_batches, table, tables_dir, tidy

SHARD_BYTES, BUCKET_WINDOWS, GROUP_SUFFIXES = 3 << 20, 800_000, 800_000
DEPTHS = 4
SAMPLED, MAX_FREQUENT = 1024, 4_000_000
_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)
_ROWS = "kind string, shard long, part int, n long, body binary"


def _pack(a: np.ndarray) -> bytes:
    """Byte planes of an integer array, compressed."""
    import zstandard

    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(a).view(np.uint8).reshape(len(a), a.itemsize).T.tobytes())


def _unpack(data: bytes, kind, n: int) -> np.ndarray:
    import zstandard

    raw = zstandard.ZstdDecompressor().decompress(data)
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(np.dtype(kind).itemsize, n).T).view(kind).reshape(n)


class Codes(dict):
    """Small numbers of words, and each word's 64-bit hash by its number."""

    def __init__(self):
        super().__init__()
        self.hashes: list[int] = []

    def __missing__(self, word: bytes) -> int:
        n = self[word] = len(self.hashes)
        self.hashes.append(xxhash.xxh64_intdigest(word))
        return n


class Windows:
    """The distinct windows of a shard: words of all its texts in one array, windows inside one text only."""

    def __init__(self, doc_ids: list, texts: list[bytes], window: int):
        codes, parts = Codes(), []
        for text in texts:
            words = text.split()
            parts.append(np.fromiter(map(codes.__getitem__, words), np.int32, len(words)))
        self.lengths = np.array([len(p) for p in parts], np.int64)
        hashes = np.array(codes.hashes, np.uint64)
        self.words = hashes[np.concatenate(parts)] if len(hashes) else np.zeros(0, np.uint64)
        del codes, parts
        ends = np.cumsum(self.lengths)
        self.starts = ends - self.lengths
        n = np.maximum(0, self.lengths - window + 1)
        #: Place of each window in the word array, and the index of its text.
        self.text = np.repeat(np.arange(len(texts), dtype=np.int32), n)
        self.at = np.repeat((self.starts - np.cumsum(n) + n).astype(np.int32), n) + np.arange(int(n.sum()), dtype=np.int32)
        self.prints = rolling(self.words, window)[self.at] if len(self.at) else np.zeros(0, np.uint64)
        self.doc_ids = np.array(doc_ids, np.int64)

    def sort(self) -> None:
        """``unique`` prints in order, the windows in that order, and where each distinct one begins."""
        self.order = np.argsort(self.prints, kind="stable")
        p = self.prints[self.order]
        self.first = np.flatnonzero(np.concatenate(([True], p[1:] != p[:-1]))) if len(p) else np.zeros(0, np.int64)
        self.unique = p[self.first]
        owners = self.doc_ids[self.text[self.order]]
        self.least = np.minimum.reduceat(owners, self.first) if len(p) else owners


def rolling(x: np.ndarray, width: int) -> np.ndarray:
    """Polynomial hash of every run of ``width`` values, by doubling; runs past the end are cut off."""
    out, size, power, factor, block = None, 0, 1, _MULTIPLIER, x
    with np.errstate(over="ignore"):
        while True:
            if width & power:
                if out is None:
                    out, size = block, power
                else:
                    n = min(len(out), max(0, len(block) - size))
                    out, size = out[:n] * factor + block[size : size + n], size + power
            power *= 2
            if power > width:
                break
            half = power // 2
            block = block[:-half] * factor + block[half:] if len(block) > half else block[:0]
            factor = factor * factor
    return out ^ (out >> np.uint64(31)) if out is not None and len(out) else np.zeros(0, np.uint64)


def _shard(row) -> tuple[list, list[bytes], list[bytes]]:
    """Document ids, texts and tags of a stored shard."""
    import zstandard

    data = zstandard.ZstdDecompressor().decompress(row)
    n = int.from_bytes(data[:8], "little")
    ids = np.frombuffer(data, "<i8", n, 8)
    sizes = np.frombuffer(data, "<i8", 2 * n, 8 + 8 * n)
    ends = 8 + 24 * n + np.cumsum(sizes)
    parts = [data[e - s : e] for s, e in zip(sizes.tolist(), ends.tolist())]
    return ids.tolist(), parts[:n], parts[n:]


def _keep_shard(ids: list, texts: list[bytes], tags: list[bytes]) -> bytes:
    import zstandard

    head = np.array([len(ids), *ids, *map(len, texts), *map(len, tags)], "<i8").tobytes()
    return zstandard.ZstdCompressor(level=3).compress(head + b"".join(texts) + b"".join(tags))


def _prefixes(w: Windows, plan, shard: int) -> np.ndarray:
    """Rows ``(depth, prefix hash, windows)`` of the prefixes of the shard's distinct windows, one window in ``plan.sampled`` counted.

    The draw depends on window and shard, so a window of many shards is counted as often as it should be. It serves only to
    size groups: results do not depend on it.
    """
    with np.errstate(over="ignore"):
        drawn = (w.prints ^ np.uint64((shard * 0xD6E8FEB86659FD93 + 1) % (1 << 64))) * _MULTIPLIER
    chosen = np.flatnonzero((drawn >> np.uint64(32)) % np.uint64(plan.sampled) == 0)
    at = w.at[chosen[np.unique(w.prints[chosen], return_index=True)[1]]]
    out = [np.zeros((0, 3), np.uint64)]
    for depth in range(1, min(DEPTHS, plan.window - 1) + 1):
        p, n = np.unique(rolling(w.words, depth)[at], return_counts=True) if len(at) else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
        out.append(np.stack((np.full(len(p), depth, np.uint64), p, n.astype(np.uint64)), axis=1))
    return np.concatenate(out)


def _read(plan, window: int):
    """Scan batches to rows of shards, window fingerprints by bucket, and a sample of their prefixes."""
    schema = to_arrow_schema(T.StructType.fromDDL(_ROWS))

    def run(batches):
        task = TaskContext.get().partitionId() if TaskContext.get() else 0
        ids, texts, tags, size, made = [], [], [], 0, 0

        def rows():
            shard = (task << 24) + made
            w = Windows(ids, texts, window)
            out = [("docs", shard, 0, len(ids), _keep_shard(ids, texts, tags))]
            u = np.sort(w.prints)
            u = u[np.concatenate(([True], u[1:] != u[:-1]))] if len(u) else u
            cuts = np.searchsorted(u, bucket_starts(plan.buckets)[1:])
            short = u >> np.uint64(64 - plan.bits)
            for b, part in enumerate(np.split(short, cuts)):
                if len(part):
                    out.append(("prints", shard, b, len(part), _pack(np.diff(part, prepend=np.uint64(0)))))
            for depth, p, n in _prefixes(w, plan, shard).tolist():
                out.append(("prefix", shard, depth, n, int(p).to_bytes(8, "little")))
            return pa.RecordBatch.from_pydict(dict(zip(schema.names, map(list, zip(*out)))), schema=schema)

        for batch in batches:
            for row in (r for at in range(0, batch.num_rows, ROWS_AT_ONCE) for r in zip(*(batch.slice(at, ROWS_AT_ONCE).column(c).to_pylist() for c in range(3)))):
                doc_id, text, tag = row
                text = (text or "").encode("utf-8")
                ids.append(doc_id)
                texts.append(text)
                tags.append((tag or "").encode("utf-8"))
                size += len(text) + 64
                if size >= SHARD_BYTES:
                    yield rows()
                    ids, texts, tags, size, made = [], [], [], 0, made + 1
        if ids:
            yield rows()
        ids, texts, tags = [], [], []
        tidy()

    return run


def bucket_starts(n: int) -> np.ndarray:
    return np.array([(i << 64) // n for i in range(n)], np.uint64)


def _twins(t) -> dict:
    """One bucket: for each shard's fingerprints, which of them another shard has too."""
    rows = list(zip(t["shard"].to_pylist(), t["part"].to_pylist(), t["n"].to_pylist(), t["body"].to_pylist()))
    values = [np.cumsum(_unpack(body, np.uint64, n)) for _, _, n, body in rows]
    every = np.concatenate(values)
    order = np.argsort(every, kind="stable")
    v = every[order]
    same = v[1:] == v[:-1]
    twin = np.zeros(len(v), bool)
    twin[order] = np.concatenate((same, [False])) | np.concatenate(([False], same))
    ends = np.cumsum([len(x) for x in values])[:-1]
    bits = [np.packbits(x).tobytes() for x in np.split(twin, ends)]
    return {"kind": ["twins"] * len(rows), "shard": [r[0] for r in rows], "part": [r[1] for r in rows], "n": [r[2] for r in rows], "body": bits}


def _bits(rows: list[tuple], n: int) -> np.ndarray:
    """Bits of all parts in order."""
    found = [np.unpackbits(np.frombuffer(body, np.uint8), count=k).astype(bool) for _, k, body in sorted(rows)]
    out = np.concatenate(found) if found else np.zeros(0, bool)
    if len(out) != n:
        raise ValueError("answers do not match the shard")
    return out


def suffix_groups(w: Windows, rows: np.ndarray, plan) -> tuple[np.ndarray, np.ndarray]:
    """Group of each suffix ``rows`` (places in the word array) by its variable-length prefix, and its first word codes."""
    depth = len(plan.frequent)
    key = full = plan.window_print(w, rows)
    open_ = np.ones(len(rows), bool)
    for d in range(plan.least_depth - 1, depth):
        prefix = rolling(w.words, d + 1)[rows] if len(rows) else full
        key = np.where(open_, prefix, key)
        open_ = open_ & np.isin(prefix, plan.frequent[d])
    key = np.where(open_, full, key)
    with np.errstate(over="ignore"):
        mixed = (key ^ (key >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    codes = np.stack([(w.words[rows + d] >> np.uint64(32)).astype(np.uint32) for d in range(depth)], axis=1) if len(rows) else np.zeros((0, depth), np.uint32)
    return ((mixed >> np.uint64(33)) % np.uint64(plan.groups)).astype(np.int64), codes


def subtree(codes: np.ndarray, prints: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffix subtree of a group: sorted order of the suffixes, and the depth in words that each shares with the next.

    The intervals of that depth array are the tree's internal nodes. Suffixes alike in the first words and in the
    fingerprint of the whole window share ``window`` words.
    """
    order = np.lexsort((prints, *codes.T[::-1]))
    c, p = codes[order], prints[order]
    alike = np.cumprod(c[1:] == c[:-1], axis=1).sum(axis=1) if len(c) > 1 else np.zeros(0, np.int64)
    return order, np.where((alike == codes.shape[1]) & (p[1:] == p[:-1]), window, alike) if len(c) > 1 else alike


def deep_nodes(depths: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Half-open ranges, in sorted order, of the leaves below each node at the depth of a window; single leaves included."""
    cut = np.flatnonzero(depths < window) + 1
    return np.concatenate(([0], cut)), np.concatenate((cut, [len(depths) + 1]))


def _subtrees(window: int):
    def step(t) -> dict:
        rows = list(zip(t["shard"].to_pylist(), t["part"].to_pylist(), t["n"].to_pylist(), t["body"].to_pylist()))
        codes, prints, least = [], [], []
        for _, _, n, body in rows:
            c, p, d = _open_suffixes(body, n)
            codes.append(c)
            prints.append(p)
            least.append(d)
        owner = np.concatenate(least)
        order, depths = subtree(np.concatenate(codes), np.concatenate(prints), window)
        first, last = deep_nodes(depths, window)
        low = np.repeat(np.minimum.reduceat(owner[order], first), last - first)
        beaten = np.zeros(len(owner), bool)
        beaten[order] = low < owner[order]
        ends = np.cumsum([len(x) for x in least])[:-1]
        bits = [np.packbits(x).tobytes() for x in np.split(beaten, ends)]
        return {"kind": ["beaten"] * len(rows), "shard": [r[0] for r in rows], "part": [r[1] for r in rows], "n": [r[2] for r in rows], "body": bits}

    return step


def _close_suffixes(codes: np.ndarray, prints: np.ndarray, least: np.ndarray) -> bytes:
    parts = [_pack(codes[:, d]) for d in range(codes.shape[1])] + [_pack(prints), _pack(least)]
    return np.array([codes.shape[1], *map(len, parts)], "<i8").tobytes() + b"".join(parts)


def _open_suffixes(body: bytes, n: int):
    depth = int.from_bytes(body[:8], "little")
    sizes = np.frombuffer(body, "<i8", depth + 2, 8)
    ends = 8 * (depth + 3) + np.cumsum(sizes)
    parts = [body[e - s : e] for s, e in zip(sizes.tolist(), ends.tolist())]
    codes = np.stack([_unpack(p, np.uint32, n) for p in parts[:depth]], axis=1)
    return codes, _unpack(parts[depth], np.uint64, n), _unpack(parts[depth + 1], np.int64, n)


def _send(w: Windows, twin: np.ndarray, plan) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct windows that go to the trees, in the order in which they are sent, their groups and first codes."""
    chosen = np.flatnonzero(twin)
    rows = w.at[w.order[w.first[chosen]]]
    group, codes = suffix_groups(w, rows, plan)
    order = np.lexsort((*codes.T[::-1], group))
    return chosen[order], group[order], codes[order]


def _cogroup(docs: DataFrame, answers: DataFrame, step, shape: str) -> DataFrame:
    """Each shard with its answers through ``step``, which yields batches of named columns."""
    schema = to_arrow_schema(T.StructType.fromDDL(shape))

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return schema.empty_table()
        ids, texts, tags = _shard(left["body"][0].as_py())
        told: dict[str, list] = {}
        for kind, part, n, body in zip(*(right[c].to_pylist() for c in ("kind", "part", "n", "body"))):
            told.setdefault(kind, []).append((part, n, body))
        out = pa.Table.from_pydict(step(left["shard"][0].as_py(), ids, texts, tags, told), schema=schema)
        del ids, texts, tags, told
        tidy()
        return out

    return docs.groupBy("shard").cogroup(answers.groupBy("shard")).applyInArrow(run, shape)


class _Plan:
    """What every task needs to know: sizes of the job and the frequent prefixes by depth."""

    def __init__(self, total_bytes: int, window: int):
        n = max(1, total_bytes // 5)
        self.window, self.sampled, self.buckets = window, SAMPLED, max(1, math.ceil(n / BUCKET_WINDOWS))
        self.bits = min(60, max(24, math.ceil(math.log2(n)) + 9))
        self.groups = max(1, math.ceil(n / 4 / GROUP_SUFFIXES))
        depths = min(DEPTHS, window - 1) if window > 1 else 1
        self.least_depth = min(depths, 1 + (n >= 1 << 24) + (n >= 1 << 31) + (n >= 1 << 38))
        self.frequent = [np.zeros(0, np.uint64)] * depths

    def learn(self, prefixes: DataFrame) -> None:
        """Prefixes over a quarter of a group's size are split by one more word.

        The driver holds ``MAX_FREQUENT`` of them at most. If there are more, every group begins at the first depth from which
        on they are few enough, or at the whole window, which needs no list: groups differ then, results do not.
        """
        big = prefixes.groupBy("part", "body").agg(F.sum("n").alias("n")).where(F.col("n") * self.sampled > GROUP_SUFFIXES // 4)
        found = {r["part"]: r["count"] for r in big.groupBy("part").count().collect()}  # a row a depth
        while sum(n for depth, n in found.items() if depth >= self.least_depth) > MAX_FREQUENT:
            self.least_depth += 1
        rows = big.where(F.col("part") >= self.least_depth).select("part", "body").collect() if any(d >= self.least_depth for d in found) else []
        for d in range(len(self.frequent)):
            self.frequent[d] = np.array([int.from_bytes(r["body"], "little") for r in rows if r["part"] == d + 1], np.uint64)

    def window_print(self, w: Windows, rows: np.ndarray) -> np.ndarray:
        return rolling(w.words, self.window)[rows] if len(rows) else np.zeros(0, np.uint64)


def _release() -> None:
    """Let the driver drop what it no longer refers to, so that finished shuffles give their disk back."""
    from pyspark import SparkContext

    gc.collect()
    if SparkContext._active_spark_context is not None:
        SparkContext._active_spark_context._jvm.System.gc()


def removed_words(doc_ids, texts: list[bytes], told: dict, plan) -> tuple[Windows, np.ndarray]:
    """Mask over the shard's words: those in a window that also starts in a document with a smaller id."""
    w = Windows(doc_ids, texts, plan.window)
    w.sort()
    twin = _bits(told.get("twins", []), len(w.unique))
    elsewhere = np.zeros(len(w.unique), bool)
    if twin.any():
        sent, group, _ = _send(w, twin, plan)
        bits = _bits(told.get("beaten", []), len(sent))
        elsewhere[sent] = bits
    number = np.zeros(len(w.prints), np.int64)
    number[w.order] = np.repeat(np.arange(len(w.unique)), np.diff(np.append(w.first, len(w.prints))))
    hit = elsewhere[number] | (w.least[number] < w.doc_ids[w.text])
    edge = np.zeros(len(w.words) + 1, np.int64)
    np.add.at(edge, w.at[hit], 1)
    np.add.at(edge, w.at[hit] + plan.window, -1)
    return w, np.cumsum(edge)[:-1] > 0


def dedup_words(docs: DataFrame, window: int, rewrite, shape: str) -> DataFrame:
    """``rewrite(doc_id, words, removed, text, tag)`` over every document of ``docs(doc_id, text)``, as rows of ``shape``.

    A string column ``tag``, if there is one, is carried along for what the rows need besides.

    ``words`` are the text's words as bytes, ``removed`` says which lie in a window of ``window`` words that also starts in a
    document with a smaller id. Windows are judged on the input. Null text has no words; a text of fewer than ``window`` words
    keeps all. Rows that repeat a ``doc_id`` are judged as one document's. A null ``doc_id`` is taken as the largest; ids must be
    whole numbers. An empty table gives an empty one; other columns but ``tag`` are not read.
    """
    spark = docs.sparkSession
    long_ids(docs, "doc_id")
    mark = F.when(F.col("doc_id").isNull(), "0").otherwise("1")  # a null id stays apart from the largest one in the tag
    tag = F.coalesce(F.col("tag"), F.lit("")) if "tag" in docs.columns else F.lit("")
    flat = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit((1 << 63) - 1)).alias("doc_id"), "text", F.concat(mark, tag).alias("tag"))
    total = flat.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    plan = _Plan(int(total), window)
    path = f"{tables_dir(spark)}/suffixes-{uuid.uuid4().hex}"
    with small_batches(spark):
        flat.mapInArrow(_read(plan, window), _ROWS).write.partitionBy("kind").parquet(path)

    def part(kind: str) -> DataFrame:
        found = spark.read.schema("shard long, part int, n long, body binary, kind string").parquet(path)
        return found.where(F.col("kind") == kind).select("shard", "part", "n", "body")

    plan.learn(part("prefix"))
    twins = materialize(group_batches(part("prints"), "part", _twins, _ROWS), "twins")
    for kind in ("prints", "prefix"):
        _drop(spark, f"{path}/kind={kind}")
    _release()
    shared = spark.sparkContext.broadcast(plan)
    stored = part("docs")

    def send(shard, ids, texts, tags, told):
        plan = shared.value
        w = Windows(ids, texts, window)
        w.sort()
        sent, group, codes = _send(w, _bits(told.get("twins", []), len(w.unique)), plan)
        cuts = np.flatnonzero(np.diff(group)) + 1
        out = [(shard, int(group[g[0]]), len(g), _close_suffixes(codes[g], w.unique[sent[g]], w.least[sent[g]])) for g in np.split(np.arange(len(sent)), cuts) if len(g)]
        return dict(zip(("shard", "part", "n", "body"), map(list, zip(*out)))) if out else {k: [] for k in ("shard", "part", "n", "body")}

    suffixes = _cogroup(stored, twins, send, "shard long, part int, n long, body binary")
    beaten = materialize(group_batches(suffixes, "part", _subtrees(window), _ROWS), "beaten")
    del suffixes
    _release()
    names = T.StructType.fromDDL(shape).names

    def finish(shard, ids, texts, tags, told):
        w, gone = removed_words(ids, texts, told, shared.value)
        out = [rewrite(i if g[:1] == b"1" else None, t.split(), gone[s : s + n], t, g[1:]) for i, t, g, s, n in zip(ids, texts, tags, w.starts.tolist(), w.lengths.tolist())]
        return dict(zip(names, map(list, zip(*out)))) if out else {k: [] for k in names}

    return _cogroup(stored, twins.unionByName(beaten), finish, shape)


def _drop(spark: SparkSession, path: str) -> None:
    discard(SimpleNamespace(_shared_path=path, sparkSession=spark))


def digest_row(doc_id, words: list[bytes], gone: np.ndarray, raw: bytes, tag: bytes) -> tuple:
    kept = b" ".join([w for w, g in zip(words, gone.tolist()) if not g]) if gone.any() else b" ".join(words)
    return doc_id, len(words), int(gone.sum()), hashlib.sha256(kept).hexdigest()


def text_row(doc_id, words: list[bytes], gone: np.ndarray, raw: bytes, tag: bytes) -> tuple:
    """Kept words joined by one space, or the text as it was if it loses nothing."""
    return doc_id, (b" ".join([w for w, g in zip(words, gone.tolist()) if not g]) if gone.any() else raw).decode(), bool(gone.any()), tag.decode()


def span_rows(doc_id, words: list[bytes], gone: np.ndarray, raw: bytes, tag: bytes) -> tuple:
    """Maximal repeated spans of a document as ``(first word, words)`` pairs."""
    edge = np.flatnonzero(np.diff(np.concatenate(([0], gone.astype(np.int8), [0]))))
    return doc_id, [{"first": int(a), "words": int(b - a)} for a, b in zip(edge[::2], edge[1::2])]


def repeated_spans(docs: DataFrame, window: int = 50) -> DataFrame:
    """``doc_id, spans``: the maximal repeats that each document shares with documents of smaller ids."""
    return dedup_words(docs, window, span_rows, "doc_id long, spans array<struct<first:int,words:int>>")


def rewritten(docs: DataFrame, window: int = 50) -> DataFrame:
    """``docs`` with repeated passages cut out of ``text``, and ``changed``; the other columns ride along, so texts move once.

    A null text becomes empty. Columns besides ``doc_id`` and ``text`` must be of types that JSON can carry; one named ``changed``
    gives way to the result.
    """
    rest = [c for c in docs.columns if c not in ("doc_id", "text", "changed")]
    tagged = docs.select("doc_id", "text", (F.to_json(F.struct(*rest)) if rest else F.lit("")).alias("tag"))
    out = dedup_words(tagged, window, text_row, "doc_id long, text string, changed boolean, tag string")
    kept = F.from_json("tag", T.StructType([docs.schema[c] for c in rest])) if rest else F.lit(None)
    return out.select("doc_id", "text", "changed", kept.alias("_rest")).select("doc_id", "text", "changed", *(F.col(f"_rest.`{c}`").alias(c) for c in rest))


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_words(table(spark, sf_dir, "documents"), 13, digest_row, "doc_id long, n_words long, n_removed long, kept_sha256 string")


QUERIES = {"op2_substring_dedup": op2_substring_dedup}
ORACLES = {
    "op2_substring_dedup": r"""
WITH d AS (
  SELECT row_number() OVER () AS row_id, doc_id, coalesce(doc_id, 9223372036854775807) AS id,
         regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents),
starts AS (SELECT row_id, id, words, unnest(range(1, len(words) - 11)) AS start FROM d WHERE len(words) >= 13),
w AS (SELECT row_id, id, start, array_to_string(words[start : start + 12], ' ') AS seq FROM starts),
shared AS (SELECT seq, min(id) AS first_id FROM w GROUP BY seq HAVING min(id) < max(id)),
beaten AS (SELECT row_id, start, unnest(range(0, 13)) AS k FROM w JOIN shared USING (seq) WHERE first_id < id),
covered AS (SELECT DISTINCT row_id, start + k AS pos FROM beaten),
each_word AS (SELECT row_id, unnest(words) AS word, unnest(range(1, len(words) + 1)) AS pos FROM d),
left_over AS (
  SELECT row_id, count(*) AS n, string_agg(word, ' ' ORDER BY pos) AS kept FROM each_word ANTI JOIN covered USING (row_id, pos) GROUP BY row_id)
SELECT doc_id, len(words) AS n_words, len(words) - coalesce(n, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN left_over USING (row_id)
"""
}
