"""Best-fit packing: best-fit decreasing over the whole corpus, planned on the histogram of piece lengths.

Texts are tokenised and cut on the executors; only the histogram of piece lengths, at most ``capacity`` rows, reaches the
driver. Best-fit decreasing treats pieces of one length alike, so the driver places whole classes of pieces into whole
classes of bins: a segment tree over remaining capacities finds the tightest open bin in logarithmic time, and the plan is
a short list of ranges whose size depends on the capacity and not on the corpus. Each piece then finds its place by its
rank among the pieces of its length, which is a count within a salt bucket plus the bucket's start.
"""

from __future__ import annotations

import hashlib
import json
import struct
import zlib
from collections import defaultdict
from unicodedata import is_normalized

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from density_release.llm.common import columns_of, map_batches, materialize, table

CAPACITY = 2048
#: Words whose ids a worker remembers.
REMEMBERED = 450_000
MAX_PLAN_ROWS, SALT_ROWS = 4_000_000, 1_000_000
#: Digest of the normaliser, splitter and merge settings that the word cache is made for.
KNOWN_SPLITTER = "b4e94907922ace7bbe30e0d3ec092dee4da38bbd5a67fae9ede282dcd197f57a"


class CapacityTree:
    """Segment tree over remaining capacities ``0..capacity``; a leaf counts the open bins that have so much room."""

    def __init__(self, capacity: int):
        self.size = 1
        while self.size <= capacity:
            self.size *= 2
        self.count = [0] * (2 * self.size)

    def add(self, room: int, bins: int) -> None:
        at = self.size + room
        while at:
            self.count[at] += bins
            at //= 2

    def tightest(self, need: int) -> int | None:
        """Smallest room of at least ``need`` that an open bin has."""
        at = self.size + need
        if self.count[at]:
            return need
        while at > 1:
            if at % 2 == 0 and self.count[at + 1]:
                at += 1
                while at < self.size:
                    at = 2 * at if self.count[2 * at] else 2 * at + 1
                return at - self.size
            at //= 2
        return None


def plan_best_fit(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int, int]]:
    """Best-fit decreasing for ``{length: pieces}``: rows ``(length, from_rank, to_rank, first_bin, per_bin, offset)``.

    A piece of rank r in ``[from_rank, to_rank)`` goes to bin ``first_bin + (r - from_rank) // per_bin`` at
    ``offset + (r - from_rank) % per_bin * length``. After a piece of length n enters the tightest bin, that bin is tighter
    still, so equal pieces stack in one bin while they fit: whole classes move at once with the same result as one by one.
    """
    tree, pools, out, bins = CapacityTree(capacity), defaultdict(list), [], 0
    for length in sorted(histogram, reverse=True):
        left, rank = histogram[length], 0
        if not 0 < length <= capacity:
            raise ValueError(f"piece of length {length} cannot be packed")
        while left:
            room = tree.tightest(length)
            if room is None:
                room, per_bin = capacity, capacity // length
                first, have = bins, -(-left // per_bin)
                bins += have
            else:
                per_bin = room // length
                first, have = pools[room].pop()
                tree.add(room, -have)
            full, rest = divmod(min(left, have * per_bin), per_bin)
            placed = full * per_bin + rest
            out.append((length, rank, rank + placed, first, per_bin, capacity - room))
            for start, number, inside in ((first, full, per_bin), (first + full, 1 if rest else 0, rest), (first + full + (rest > 0), have - full - (rest > 0), 0)):
                over = room - inside * length
                if number > 0 and over > 0:
                    pools[over].append((start, number))
                    tree.add(over, number)
            rank += placed
            left -= placed
    return out


def splits_words(vocabulary: str) -> bool:
    """Whether the vocabulary's normaliser and splitter are those that ``WordCache`` knows: composed lower-case text, cut at white
    space, letters apart from digits and signs, byte-level merges."""
    with open(vocabulary, encoding="utf-8") as f:
        found = json.load(f)
    return hashlib.sha256(json.dumps([found.get(k) for k in ("normalizer", "pre_tokenizer")] + [{k: v for k, v in found["model"].items() if k not in ("vocab", "merges")}], sort_keys=True).encode()).hexdigest() == KNOWN_SPLITTER and all(t["content"].startswith("<|") for t in found.get("added_tokens", []))


class WholeTexts:
    """Ids of whole texts, for vocabularies of any other kind."""

    def __init__(self, tokenizer):
        self.tokenizer = tokenizer

    def ids(self, text: str | None) -> bytes:
        found = self.tokenizer.encode(text or "", add_special_tokens=False).ids
        return struct.pack(f"<{len(found)}I", *found)


class WordCache(dict):
    """Packed ids of each white-space separated word, from the real tokenizer.

    The vocabulary's normaliser and splitter never join across white space, so a text's ids are its words' ids in order.
    Nor do they join a letter or digit with punctuation behind it, or tell ASCII capitals from small letters: a new word
    that is a known one but for these is put together from the known parts.
    """

    TAIL = b".,;:!?|%&$#*"

    def __init__(self, tokenizer, most: int = REMEMBERED):
        super().__init__()
        self.tokenizer, self.most = tokenizer, most
        self.model = tokenizer.model
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # the byte-level alphabet: these bytes stand for themselves
        hidden = [b for b in range(256) if b not in set(shown)]
        self.alphabet = {b: chr(256 + i) for i, b in enumerate(hidden)}

    def __missing__(self, word: bytes) -> bytes:
        packed = self.encode(word)
        if len(word) <= 48:
            if len(self) >= self.most:
                self.clear()
            self[word] = packed
        return packed

    def encode(self, word: bytes) -> bytes:
        core = word.rstrip(self.TAIL)
        if core and core != word and core.decode("utf-8")[-1].isalnum():
            return self[core] + self[word[len(core) :]]
        if word.isascii() and not word.islower() and b"<|" not in word and (small := word.lower()) != word:
            return self[small]
        text = word.decode("utf-8")
        if text.isalpha() and max(text) < "\u0250" and text.lower() == text and is_normalized("NFC", text):
            # one run of small Latin letters is one piece of the splitter: straight to the merges
            ids = [t.id for t in self.model.tokenize(word.decode("latin-1").translate(self.alphabet))]
        else:
            ids = self.tokenizer.encode(text, add_special_tokens=False).ids
        return struct.pack(f"<{len(ids)}I", *ids)

    def ids(self, text: str | None) -> bytes:
        return b"".join([self[w] for w in (text or "").encode("utf-8").split()])


def tokenize_pieces(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, separator: int = 0, with_ids: bool = False, remembered: int = REMEMBERED) -> DataFrame:
    """Pieces of ``docs(doc_id, text)``: ``doc_id, piece, start, length, ids_crc32`` and, if asked for, ``ids``.

    Null text counts as empty and becomes one piece that holds the separator alone. Repeated rows give repeated pieces.
    ``remembered`` words' ids are kept by a worker, which trades its memory for time and changes no result.
    """
    end, known = struct.pack("<I", separator), splits_words(vocabulary)

    def make():
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(vocabulary)
        cache = WordCache(tokenizer, remembered) if known else WholeTexts(tokenizer)

        def cut(batch):
            rows = []
            for doc_id, text in zip(batch["doc_id"], batch["text"]):
                ids = cache.ids(text) + end
                for piece, at in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[at : at + 4 * capacity]
                    row = (doc_id, piece, at // 4, len(part) // 4, zlib.crc32(part))
                    rows.append((*row, np.frombuffer(part, "<u4")) if with_ids else row)
            return columns_of(rows, columns)

        return cut

    columns = ["doc_id", "piece", "start", "length", "ids_crc32", *(["ids"] if with_ids else [])]
    kind = dict(docs.dtypes)["doc_id"]
    shape = f"doc_id {kind}, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * with_ids
    return map_batches(docs.select("doc_id", "text"), make, shape)


def pack(pieces: DataFrame, capacity: int = CAPACITY, salts: int | None = None) -> DataFrame:
    """``pieces`` with ``sequence_id`` and ``offset``, in as few sequences as best-fit decreasing finds.

    ``pieces`` must be a stable table (see ``materialize``). An empty table packs into no sequence. Pieces of one length may
    be any share of all: they are ranked within salt buckets of the digest of ``doc_id`` and ``piece``, as many as keep a bucket
    within ``SALT_ROWS`` rows. The plan is broadcast; its rows are bounded by the capacity and checked.
    """
    spark = pieces.sparkSession
    salts = salts or max(256, -(-pieces.count() // SALT_ROWS))
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(salts)).cast("int"))
    counts = salted.groupBy("length", "salt").count()
    histogram = {int(r["length"]): int(r["n"]) for r in counts.groupBy("length").agg(F.sum("count").alias("n")).collect()}
    plan = plan_best_fit(histogram, capacity)
    if len(plan) > MAX_PLAN_ROWS:
        raise ValueError("packing plan over its bound")
    frame = spark.createDataFrame(plan or [(0,) * 6], "length long, low long, high long, first_bin long, per_bin long, base long")
    before = Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("length", "salt", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("before"))
    order = Window.partitionBy("length", "salt").orderBy("doc_id", "piece")
    ranked = salted.withColumn("in_salt", F.row_number().over(order) - 1).join(starts, ["length", "salt"]).withColumn("rank", F.col("before") + F.col("in_salt"))
    on = (ranked["length"] == frame["length"]) & (ranked["rank"] >= frame["low"]) & (ranked["rank"] < frame["high"])
    k = F.col("rank") - F.col("low")
    return ranked.join(F.broadcast(frame), on).select(
        *(ranked[c] for c in pieces.columns), (F.col("first_bin") + F.floor(k / F.col("per_bin"))).cast("long").alias("sequence_id"), (F.col("base") + F.pmod(k, F.col("per_bin")) * ranked["length"]).cast("long").alias("offset")
    )


def sequences(packed: DataFrame) -> DataFrame:
    """The packed sequences themselves: ``sequence_id, ids, doc_ids`` from pieces that carry ``ids``; a group holds at most the capacity."""
    rows = F.array_sort(F.collect_list(F.struct("offset", "ids", "doc_id")))
    return packed.groupBy("sequence_id").agg(rows.alias("r")).select("sequence_id", F.flatten("r.ids").alias("ids"), F.col("r.doc_id").alias("doc_ids"))


def vocabulary_path() -> str:
    from density_release import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def pack_documents(docs: DataFrame, vocabulary: str | None = None, capacity: int = CAPACITY, remembered: int = REMEMBERED) -> DataFrame:
    return pack(materialize(tokenize_pieces(docs, vocabulary or vocabulary_path(), capacity, remembered=remembered), "pieces"), capacity)


def op1_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))


QUERIES = {"op1_best_fit_packing": op1_best_fit_packing}
