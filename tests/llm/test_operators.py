"""Corpus operators against brute force, exact round trips and held-out accuracy, with nulls, ties and odd texts."""

import hashlib
import random
import re
import struct
import zlib
from itertools import combinations

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from density_release.llm import embedding_links, html_text, license_scan, media_columns, mixing, packing, quality, simhash, substring_dedup, url_filter
from density_release.llm.common import components

WORD = re.compile(r"[^\x20\x09-\x0D]+")
ODD = [None, "", " \t\n", "one", "one two", "ÉTÉ\u00a0été x\u0001y", "a " * 30, "z" * 5000, "Tie tie TIE", "Tie tie TIE"]


def frame(spark, rows, shape="doc_id long, text string"):
    return spark.createDataFrame(rows, shape)


def texts(n=60, seed=1):
    g = random.Random(seed)
    words = [f"w{k}" for k in range(400)]
    out = [" ".join(g.choice(words) for _ in range(g.randint(0, 90))) for _ in range(n)]
    passage = " ".join(g.choice(words) for _ in range(60))
    for k in (3, 17, 40):
        out[k] += " " + passage + " " + out[k + 1]
    out[20] = out[10]
    out[21] = out[10]
    return [*ODD, *out]


def groups(n, linked):
    up = list(range(n))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in linked:
        x, y = root(a), root(b)
        up[max(x, y)] = min(x, y)
    return [root(k) for k in range(n)]


def test_components(spark):
    edges = [(1, 2), (2, 3), (9, 8), (5, 5), (3, 1), (20, 1), (30, 31), (31, 32), (32, 33), (33, 34)]
    got = {r["node"]: r["component"] for r in components(frame(spark, edges, "a long, b long")).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 20: 1, 8: 8, 9: 8, 30: 30, 31: 30, 32: 30, 33: 30, 34: 30}
    assert components(frame(spark, [], "a long, b long")).count() == 0


# Packing


def test_plan_equals_one_by_one():
    g = random.Random(3)
    for _ in range(20):
        lengths = [g.randint(1, 100) for _ in range(g.randint(0, 300))]
        bins = []
        for n in sorted(lengths, reverse=True):
            fit = [k for k, left in enumerate(bins) if left >= n]
            if fit:
                bins[min(fit, key=lambda k: bins[k])] -= n
            else:
                bins.append(100 - n)
        histogram = {n: lengths.count(n) for n in set(lengths)}
        plan = packing.plan_best_fit(histogram, 100)
        used, seen = {}, {}
        for n, low, high, first, per, base in plan:
            for r in range(low, high):
                used.setdefault(first + (r - low) // per, []).append((base + (r - low) % per * n, n))
                seen[n] = seen.get(n, 0) + 1
        assert seen == histogram and len(used) == len(bins)
        for places in used.values():
            at = 0
            for start, n in sorted(places):
                assert start == at
                at += n
            assert at <= 100


def test_capacity_tree():
    tree, held = packing.CapacityTree(50), {}
    g = random.Random(1)
    for _ in range(500):
        room = g.randint(0, 50)
        held[room] = held.get(room, 0) + 1
        tree.add(room, 1)
        if g.random() < 0.5:
            k = g.choice([r for r, n in held.items() if n])
            held[k] -= 1
            tree.add(k, -1)
        need = g.randint(0, 50)
        assert tree.tightest(need) == min((r for r, n in held.items() if n and r >= need), default=None)


def test_packing_round_trip(spark):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.vocabulary_path())
    rows = [(k, t) for k, t in enumerate([*texts(), "It's <|endoftext|>. A<|STARTOFTEXT|>b don't J\u030coe İx ²³. “q”,", "word " * 3000])] + [(5, "repeated row"), (5, "repeated row"), (None, "no id")]
    pieces = packing.tokenize_pieces(frame(spark, rows), packing.vocabulary_path(), with_ids=True)
    from density_release.llm.common import materialize

    packed = packing.pack(materialize(pieces, "test-pieces"))
    out = packed.collect()
    by = {}
    for r in out:
        assert zlib.crc32(struct.pack(f"<{r['length']}I", *r["ids"])) == r["ids_crc32"] and len(r["ids"]) == r["length"]
        by.setdefault(r["doc_id"], []).append(r)
    for k, t in rows[:-3]:
        if k == 5:
            continue
        own = sorted(by[k], key=lambda r: r["piece"])
        ids = [i for r in own for i in r["ids"]]
        assert ids == tok.encode(t or "", add_special_tokens=False).ids + [0]
        assert all(r["start"] == r["piece"] * 2048 for r in own)
    assert len(by[5]) == 3 and len(by[None]) == 1
    for r in packing.sequences(packed).collect():
        assert 0 < len(r["ids"]) <= 2048
    assert packing.pack_documents(frame(spark, [])).count() == 0


# Substring dedup


@pytest.mark.parametrize("window", [1, 4, 13])
def test_substrings_by_brute_force(spark, window, monkeypatch):
    monkeypatch.setattr(substring_dedup, "SHARD_BYTES", 2000)
    docs = list(enumerate(texts()))
    random.Random(2).shuffle(docs)
    first = {}
    for k, t in sorted(docs):
        w = WORD.findall(t or "")
        for i in range(len(w) - window + 1):
            first.setdefault(tuple(w[i : i + window]), k)
    want = {}
    for k, t in docs:
        w = WORD.findall(t or "")
        gone = [any(first[tuple(w[s : s + window])] < k for s in range(max(0, i - window + 1), min(i, len(w) - window) + 1)) for i in range(len(w))]
        kept = " ".join(x for x, g in zip(w, gone) if not g)
        want[k] = (len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest())
    out = substring_dedup.dedup_words(frame(spark, docs).repartition(3), window, substring_dedup.digest_row, "doc_id long, n_words long, n_removed long, kept_sha256 string")
    assert {r[0]: tuple(r)[1:] for r in out.collect()} == want


def test_substrings_odd_tables(spark):
    assert substring_dedup.repeated_spans(frame(spark, []), 5).count() == 0
    docs = spark.createDataFrame([(2, "a b c d e f", "x"), (None, "a b c d e g", None), (1, "q a b c d e", "y"), (1, "q a b c d e", "y")], "doc_id long, text string, source string")
    got = {(r["doc_id"], r["text"], r["source"]) for r in substring_dedup.rewritten(docs, 5).collect()}
    assert got == {(2, "f", "x"), (None, "g", None), (1, "q a b c d e", "y")}


@pytest.mark.parametrize("most", [0, 3, 1000])
def test_frequent_prefixes_are_split(spark, monkeypatch, most):
    plans = []
    monkeypatch.setattr(substring_dedup, "GROUP_SUFFIXES", 40)
    monkeypatch.setattr(substring_dedup, "SAMPLED", 1)
    monkeypatch.setattr(substring_dedup, "MAX_FREQUENT", most)
    learn = substring_dedup._Plan.learn
    monkeypatch.setattr(substring_dedup._Plan, "learn", lambda plan, prefixes: (learn(plan, prefixes), plans.append(plan)))
    monkeypatch.setattr(substring_dedup, "SHARD_BYTES", 3000)
    docs = [(k, "the same start of it all " + " ".join(f"x{(k * 7 + i) % 50}" for i in range(30))) for k in range(40)]
    out = substring_dedup.repeated_spans(frame(spark, docs).repartition(4), 8).collect()
    held = [len(x) for x in plans[0].frequent]
    assert sum(held) <= most and (most == 0) == (plans[0].least_depth > substring_dedup.DEPTHS) and (most < 1000 or min(held) > 0)
    first = {}
    for k, t in docs:
        w = t.split()
        for i in range(len(w) - 7):
            first.setdefault(tuple(w[i : i + 8]), k)
    for r in out:
        w = dict(docs)[r["doc_id"]].split()
        gone = {i for s in r["spans"] for i in range(s["first"], s["first"] + s["words"])}
        assert gone == {i + j for i in range(len(w) - 7) for j in range(8) if first[tuple(w[i : i + 8])] < r["doc_id"]}


def test_rolling_hash_is_positional():
    x = np.random.default_rng(0).integers(0, 2**63, 200).astype(np.uint64)
    for width in (1, 2, 3, 13, 50):
        h = substring_dedup.rolling(x, width)
        assert len(h) == 200 - width + 1 and (substring_dedup.rolling(x[7:], width)[:5] == h[7:12]).all()
    assert len(substring_dedup.rolling(x[:3], 4)) == 0


# Media


def test_media_round_trip(spark):
    for data in (b"", b"x", bytes(range(256)) * 3, b"\x00" * 64):
        p = media_columns.pad(data)
        assert media_columns.decode_png(media_columns.encode_png(p)) == p and len(p) % 64 == 0 and len(p) > 0
    page = '<h1>A &amp; B</h1><figure><img src="digest:d1" alt="old"><figcaption>cap <b>one</b></figcaption></figure>tail<video data-digest=d2></video><script>no</script>'
    assert media_columns.parse_items(page) == [
        {"pos": 0, "kind": "text", "text": "A & B", "digest": None, "caption": None}, {"pos": 1, "kind": "media", "text": None, "digest": "d1", "caption": "cap one"},
        {"pos": 2, "kind": "text", "text": "tail", "digest": None, "caption": None}, {"pos": 3, "kind": "media", "text": None, "digest": "d2", "caption": None},
    ]
    assert media_columns.parse_items(None) == []


def test_media_query(spark, sf):
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    out = media_columns.op3_media_columns(spark, sf).collect()
    assert len(out) == len(docs)
    for r in out:
        b = docs[r["doc_id"]].encode()
        p = media_columns.pad(b)
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(b), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
        assert r["caption"] == f"{len(b)} bytes" and r["media_sha256"] == hashlib.sha256(media_columns.encode_png(p)).hexdigest()


# Embeddings


def test_embedding_links_by_brute_force(spark):
    g = np.random.default_rng(4)
    base = g.standard_normal((25, 16))
    rows = []
    for k in range(400):
        v = base[k % 25] + g.standard_normal(16) * (0.15 if k % 3 else 0.6)
        rows.append((k, [float(x) for x in v.astype(np.float32)], int(k % 25 % 3)))
    rows += [(400, rows[0][1], 0), (401, rows[0][1], 0), (402, None, 0), (403, [0.0] * 16, 0), (404, [float("nan")] * 16, 1), (405, rows[1][1], None), (406, [None, 1.0] * 8, 1), (407, [], 1)]
    got = {r["vec_id"]: r for r in embedding_links.link_embeddings(spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int"), leaf_rows=64, trees=16).collect()}
    x = [embedding_links.unit(e) if lab is not None else None for _, e, lab in rows]
    linked = [(a, b) for a, b in combinations(range(len(rows)), 2) if x[a] is not None and x[b] is not None and rows[a][2] == rows[b][2] and x[a] @ x[b] >= 0.93]
    found = sum(r["n_links"] for r in got.values()) // 2
    assert len(got) == len(rows) and len(linked) > 100 and 0.97 * len(linked) <= found <= len(linked)
    for k in range(402, 408):
        assert got[k]["n_links"] == 0 and got[k]["component_id"] == k and got[k]["kept"]
    assert got[400]["component_id"] == got[0]["component_id"] and got[0]["n_links"] >= 2
    assert embedding_links.link_embeddings(spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).count() == 0


def test_embedding_links_of_large_groups(spark, monkeypatch):
    """Groups over the rows of a task's matrix are compared whole: one leaf, and leaves of trees that other pairs share too."""
    monkeypatch.setattr(embedding_links, "GROUP_ROWS", 40)
    g = np.random.default_rng(6)
    centre = g.standard_normal(16)
    rows = [(k, [float(v) for v in (centre + g.standard_normal(16) * 0.35).astype(np.float32)], k % 7 // 6) for k in range(420)]
    x = np.array([embedding_links.unit(e) for _, e, _ in rows])
    label = np.array([r[2] for r in rows])
    linked = (x @ x.T >= 0.93) & (label[:, None] == label)
    np.fill_diagonal(linked, False)
    want = groups(len(rows), list(zip(*np.nonzero(linked))))
    assert 2_000 < linked.sum() < 0.5 * linked.size
    for leaf_rows, spill in ((1000, 0.02), (100, 2.0)):
        got = {r["vec_id"]: r for r in embedding_links.link_embeddings(spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int"), leaf_rows=leaf_rows, spill=spill).collect()}
        assert [got[k]["n_links"] for k in range(len(rows))] == linked.sum(axis=1).tolist()
        assert [got[k]["component_id"] for k in range(len(rows))] == want


# Mixing


def test_mixing_meets_limit_and_quota(spark):
    rows = [(k, "w " * (5 + k % 7), "big" if k % 10 else ("small" if k % 20 else None)) for k in range(2000)] + [(9000, None, "empty"), (9001, "", "empty")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string").withColumn("epoch", F.lit("clash"))
    plan = {r["source"]: r for r in mixing.decisions(docs).collect()}
    assert max(r["epochs"] for r in plan.values()) <= 2.0 + 1e-6 and plan["=big"]["epochs"] == 1.0
    assert plan["=small"]["epochs"] > 1.5 and plan["=empty"]["weight"] == 0 and abs(sum(r["weight"] for r in plan.values()) - 1) < 1e-6
    mixed = mixing.mix(docs)
    assert mixed.columns == ["doc_id", "text", "source", "epoch", "place", "block"]
    out = mixed.collect()
    taken = {}
    for r in out:
        taken[r["doc_id"]] = taken.get(r["doc_id"], 0) + 1
    assert set(taken) == {r[0] for r in rows}
    for s in ("big", "small", None):
        n = sum(len((r["text"] or "").split()) for r in out if r["source"] == s)
        assert 0 <= n - plan["" if s is None else "=" + s]["quota"] <= 12
    entropy = {r["source"]: r["weight"] for r in mixing.source_plan(docs.groupBy("source").agg(F.sum(mixing.token_count(F.col("text"))).alias("tokens")), entropy=0.9).collect()}
    assert abs(-sum(w * np.log(w) for w in entropy.values() if w) - 0.9) < 1e-3
    assert mixing.mix(docs.drop("epoch").limit(0)).count() == 0


def test_mixing_is_native(spark, sf):
    plan = mixing.op5_mix_sources(spark, sf)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


# Licences


def test_license_scan_by_brute_force(spark):
    scanner = license_scan.Scanner(license_scan.TEMPLATES)
    line = "Released under the MIT License."
    assert [h[0] for h in scanner.scan("some words " + line + " more words")] == ["mit"]
    assert scanner.scan(None) == [] and scanner.scan("") == [] and scanner.scan("licensed under stars and the moon") == []
    g = random.Random(5)
    vocabulary = [w for t in license_scan.TEMPLATES.values() for w in license_scan.words_of(t)]
    for _ in range(60):
        words = [g.choice(vocabulary) for _ in range(g.randint(0, 25))]
        name = g.choice(sorted(license_scan.TEMPLATES))
        own = license_scan.words_of(license_scan.TEMPLATES[name])
        own = [w for w in own if g.random() < 0.95]
        text = " ".join([*words, *own, *words[:3]])
        w = license_scan.words_of(text)
        for t in scanner.templates:
            best = 0.0
            for i in range(len(w)):
                for j in range(i + 2, len(w) + 1):
                    mine = list(zip(w[i:j], w[i + 1 : j]))
                    shared = sum(min(mine.count(b), n) for b, n in t.bigrams.items())
                    best = max(best, 2 * shared / (len(mine) + t.size))
            hits = [h for h in scanner.scan(text) if h[0] == t.name]
            assert bool(hits) == (best >= 0.8 - 1e-9)
            if hits:
                assert abs(max(h[3] for h in hits) - best) < 1e-9
    rows = license_scan.scan_licenses(frame(spark, [(1, line), (1, line), (2, None), (3, line + " " + line)])).collect()
    assert sorted(r["doc_id"] for r in rows) == [1, 1, 3, 3]


# SimHash


def naive_fingerprint(text):
    w = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    runs = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or ([" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(r.encode(), 42) for r in runs]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash_by_brute_force(spark):
    own = texts()
    rows = list(enumerate([*own, own[15] + " w1", own[16] + " w2 w3"]))
    got = {r["doc_id"]: r for r in simhash.near_duplicates(frame(spark, rows)).collect()}
    fp = [naive_fingerprint(t) for _, t in rows]
    want = groups(len(rows), [(a, b) for a, b in combinations(range(len(rows)), 2) if bin(fp[a] ^ fp[b]).count("1") <= 3])
    assert [got[k]["fp"] % (1 << 64) for k in range(len(rows))] == fp
    assert [got[k]["component_id"] for k in range(len(rows))] == want
    assert simhash.near_duplicates(frame(spark, [])).count() == 0


def test_simhash_keys_cover():
    for size in (3, 5):
        keys = simhash.covering_keys(5, size)
        assert all(any(set(k) <= set(c) for k in keys) for c in combinations(range(8), 5))


@pytest.mark.parametrize("limit", [2, 50])
def test_large_lists_are_exact(monkeypatch, limit):
    monkeypatch.setattr(simhash, "BLOCK_LIST", limit)
    g = np.random.default_rng(1)
    low = g.integers(0, 1 << 12, 300).astype(np.uint64) | (g.integers(0, 4, 300).astype(np.uint64) << np.uint64(40))
    fp = np.unique(low)
    forest = simhash.Forest(len(fp))
    simhash.link_list(fp, np.arange(len(fp)), forest, 3, (7, 6, 4))
    want = groups(len(fp), [(a, b) for a, b in combinations(range(len(fp)), 2) if int(fp[a] ^ fp[b]).bit_count() <= 3])
    assert [forest.root(k) for k in range(len(fp))] == want


def test_near_copies_by_jaccard(spark):
    g = random.Random(8)
    base = [" ".join(f"v{g.randint(0, 900)}" for _ in range(120)) for _ in range(40)]
    rows = list(base)
    for k, t in enumerate(base):
        for edits in (1, 2, 3, 8):
            w = t.split()
            for _ in range(edits):
                w[g.randrange(len(w))] = f"e{g.randint(0, 99)}"
            rows.append(" ".join(w))
    rows += ODD
    sets = [set(simhash.shingle_hashes(t, 5, True).tolist()) for t in rows]
    linked = [(a, b) for a, b in combinations(range(len(rows)), 2) if (not sets[a] and not sets[b]) or len(sets[a] & sets[b]) >= 0.8 * max(1, len(sets[a] | sets[b]))]
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_copies(frame(spark, list(enumerate(rows)))).collect()}
    want = groups(len(rows), linked)
    assert sum(got[k] == want[k] for k in range(len(rows))) >= 0.98 * len(rows)
    assert all(want[got[k]] == want[k] for k in range(len(rows)))  # nothing is joined that is not linked


def near_copy_cases():
    """Families below the threshold with true copies of larger ids, sets of few shingles, and long texts at about the threshold."""
    g = random.Random(12)
    word = lambda: f"q{g.randrange(10**7)}"
    rows = []
    for _ in range(25):
        base = [word() for _ in range(304)]
        for swaps in (9, 9, 9, 9, 9, 4):
            w = list(base)
            for at in g.sample(range(30), swaps) if swaps == 9 else range(60, 60 + 5 * swaps, 5):
                w[at * 10 if swaps == 9 else at] = word()
            rows.append(" ".join(w))
        rows.append(" ".join(base))
    for n in (8, 9, 12, 17, 24):
        for _ in range(30):
            w = [word() for _ in range(n)]
            rows += [" ".join(w), " ".join([*w, word()])]
    for _ in range(60):
        w = [word() for _ in range(504)]
        rows.append(" ".join(w))
        for at in range(11):
            w[at * 44] = word()
        rows.append(" ".join(w))
    return rows


def test_near_copies_lose_no_pair(spark):
    rows = near_copy_cases()
    sets = [set(simhash.shingle_hashes(t, 5, True).tolist()) for t in rows]
    linked = [(a, b) for a, b in combinations(range(len(rows)), 2) if b - a < 7 and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_copies(frame(spark, list(enumerate(rows)))).collect()}
    assert len(linked) > 200 and [got[k] for k in range(len(rows))] == groups(len(rows), linked)


def test_near_copies_go_through_the_byte_index(spark, monkeypatch):
    """Fingerprints within three bits are paired by the lists of positional bytes; these pairs are verified on whole sets."""
    g = random.Random(31)
    rows = []
    for _ in range(30):
        w = [f"u{g.randrange(10**6)}" for _ in range(400)]
        rows += [" ".join(w), " ".join([*w[:-1], "end"]), " ".join(w), " ".join([*w[: 400 - 60], *(f"r{k}" for k in range(60))])]
    prints = [simhash.fingerprint(simhash.shingle_hashes(t, 5, True)) for t in rows]
    near = [(a, b) for a, b in combinations(range(len(rows)), 2) if (prints[a] ^ prints[b]).bit_count() <= 3]
    inner, seen = simhash.links, []

    def spy(classes, most):
        out = inner(classes, most)
        seen.append((sorted(r["fp"] % 2**64 for r in classes.collect()), [(r["a"], r["b"]) for r in out.collect()]))
        return out

    monkeypatch.setattr(simhash, "links", spy)
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_copies(frame(spark, list(enumerate(rows)))).collect()}
    assert len(seen) == 1 and seen[0][0] == sorted(set(prints))
    exact = [(a, b) for a, b in combinations(range(len(rows)), 2) if prints[a] == prints[b]]
    assert len(seen[0][1]) > 15 and groups(len(rows), [*exact, *seen[0][1]]) == groups(len(rows), near)
    sets = [set(simhash.shingle_hashes(t, 5, True).tolist()) for t in rows]
    linked = [(a, b) for a, b in combinations(range(len(rows)), 2) if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]
    assert [got[k] for k in range(len(rows))] == groups(len(rows), linked)


def test_index_pairs_of_repeated_fingerprints(spark):
    rows = [(0, 9), (0, 4), (0, 7), (7, 5), (15, 6), (-1, 1), (-1, 2)]
    pairs = {tuple(r) for r in simhash.index_pairs(spark.createDataFrame(rows, "fp long, rep int")).collect()}
    assert pairs == {(4, 7), (4, 9), (4, 5), (5, 6), (1, 2)}
    assert simhash.index_pairs(spark.createDataFrame([], "fp long, rep long")).count() == 0


def test_near_copies_beyond_the_first_candidate():
    """A member whose first candidate may fail is offered all others of its list that are not joined with it yet."""
    import pyarrow as pa

    for size in (3, 70):  # lists compared by lags, and leader by leader
        ids = list(range(10, 10 + size))
        same = {"key": [5] * size, "rep": ids, "n": [100] * size, "at": [0] * size, "s0": [1] * size, "s1": [2] * size}
        pairs = lambda every, joined: set(zip(*simhash._candidates(0.8, every)(pa.table({**same, "joined": joined})).values()))  # noqa: B023, E731
        assert pairs(False, ids) == {(10, k) for k in ids[1:]}
        assert pairs(True, ids) == set(combinations(ids, 2))
        assert pairs(True, [10, 10, *ids[2:]]) == set(combinations(ids, 2)) - {(10, 11)}
        assert pairs(True, [10] * size) == set()


# Quality


def test_quality_held_out(spark):
    g = random.Random(3)
    words = [f"w{k}" for k in range(800)]
    rows, labels = [], []
    for k in range(2400):
        t = [g.choice(words) for _ in range(g.randint(20, 120))]
        grade = k % 3
        if grade == 0:
            t[g.randrange(len(t))] = g.choice(["badword.", "Nasty", "vile,"])
        elif grade == 1:
            t = [w + "%%%" for w in t] if k % 2 else [t[0]] * len(t)
        rows.append((k, " ".join(t)))
        labels.append((k, None if grade == 0 else int(grade == 2), int(grade == 0)))
    docs, rated = frame(spark, [*rows, (5000, None), (5001, "")]), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    model = quality.train(docs, rated.where("doc_id < 2100"))
    out = {r["doc_id"]: r for r in quality.scored(docs, model).collect()}
    right = sum(out[k]["kept"] == (k % 3 == 2) for k in range(2100, 2400))
    assert right >= 285 and model.thresholds == sorted(model.thresholds) and set(out[5000].asDict()) == {"doc_id", "text", "expected_grade", "good_probability", "kept"}
    grades = [np.mean([out[k]["expected_grade"] for k in range(2100, 2400) if k % 3 == g]) for g in range(3)]
    assert grades[0] < grades[2] and grades[1] < grades[2]


def test_quality_without_labels(spark):
    docs = frame(spark, [(1, "a b c"), (2, None)])
    model = quality.train(docs, spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert [r["kept"] for r in quality.scored(docs, model).collect()] == [True, True]
    assert quality.scored(docs.limit(0), model).count() == 0


# HTML


def test_html_main_text():
    page = """<html><head><title>T</title><style>p{}</style></head><body><nav><ul><li><a href=x>Home</a></li></ul></nav>
    <div class="cookie-banner">We use cookies on this site for everything</div><article><h1>Big &amp; small</h1><p>One  line<br>here.<p>It.
    <script>var t="</p>";</script><aside>Side text that is long enough to be mistaken for prose by its length alone, or so it seems</aside><p>A <a href=y>link</a> in it &lt;ok&gt;.</p></article>
    <section id="comments"><p>First! I liked this article a lot and I will tell all of my friends about it today.</p></section><footer>(c) us</footer></body>"""
    assert html_text.main_text(page) == "Big & small\n\nOne line here.\n\nIt.\n\nA link in it <ok>."
    for odd in (None, "", "<", "<!-- open", "<p", "<script>alert(1)", "</div></article>", "<a title='x>y</a>"):
        assert isinstance(html_text.main_text(odd), str)


def test_html_tables(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    out = {r["page_id"]: r for r in html_text.op9_html_text(spark, sf).collect()}
    for r in pages.collect():
        article = re.search(r"<article>(.*)</article>", r["html"], re.S)[1]
        import html

        blocks = [" ".join(html.unescape(re.sub(r"</?b>", "", b.replace("<br>", " "))).split()) for b in re.split(r"</?(?:p|h1)>", article)]
        want = "\n\n".join(b for b in blocks if b)
        assert out[r["page_id"]]["text"] == want and out[r["page_id"]]["n_chars"] == len(want)
    empty = spark.createDataFrame([(1, None, None), (2, "u", "")], "page_id long, url string, html string")
    assert [(r["text"], r["n_chars"]) for r in html_text.extract(empty).collect()] == [("", 0), ("", 0)]


# URLs


def test_urls(spark):
    cases = {
        "http://a.example.com/en/7/x?y": ("a.example.com", "/en/7/x", "example.com/en/7", "allow"), "HTTP://EXAMPLE.com/en/8": ("example.com", "/en/8", "com/en/", "block"),
        "https://x.net/de/8": ("x.net", "/de/8", "net/de/", "allow"), "https://q.example.net/de/81#t": ("q.example.net", "/de/81", "example.net/de/8", "block"),
        "https://notexample.net/de/8": ("notexample.net", "/de/8", "net/de/", "allow"), "ftp://o.org/es": ("o.org", "/es", None, "allow"), "no scheme": ("", "", None, "allow"), "://com/en/": ("com", "/en/", "com/en/", "block"),
        "http://É.com?x": ("É.com", "", None, "allow"), "a://b://com/en/": ("b:", "//com/en/", None, "allow"),
    }
    rows = [*((k, u) for k, u in enumerate(cases)), (90, None), (91, "")]
    out = {r["page_id"]: tuple(r)[1:] for r in url_filter.filter_urls(spark.createDataFrame(rows, "page_id long, url string").withColumn("host", F.lit("clash"))).collect()}
    assert [out[k] for k in range(len(cases))] == list(cases.values())
    assert out[90] == out[91] == ("", "", None, "allow")


def test_urls_by_every_rule_and_sql(spark):
    import duckdb

    words = {"com/en/": "block", "example.com/en/7": "allow", "net/de/": "allow", "example.net/de/8": "block", "org/es/": "block"}
    assert {h + p: v for h, p, v in url_filter.CONTRACT_RULES} == words
    rows = [(k, f"https://{host}.{rule}{tail}") for k, (rule, host, tail) in enumerate((r, h, t) for r in words for h in ("a", "b.c") for t in ("", "9?q", "/z#t"))]
    out = sorted(tuple(r) for r in url_filter.filter_urls(spark.createDataFrame(rows, "page_id long, url string")).collect())
    assert {(r[3], r[4]) for r in out} == set(words.items())
    db = duckdb.connect()
    db.execute("CREATE TABLE pages (page_id BIGINT, url VARCHAR)")
    db.executemany("INSERT INTO pages VALUES (?, ?)", rows)
    assert sorted(db.execute(url_filter.ORACLES["op10_url_filter"]).fetchall()) == out


def test_digest_collisions_are_told_apart():
    data = url_filter.build_table([("a.com", "/", "block"), ("b.com", "/", "allow")], digest=lambda s: 7)
    table = url_filter.DigestTable(memoryview(data), digest=lambda s: 7)
    assert [url_filter.judge(table, [h], ["/x"])[0] for h in ("a.com", "b.com", "c.com")] == [("a.com/", "block"), ("b.com/", "allow"), (None, "allow")]
    with pytest.raises(ValueError):
        url_filter.MAX_TABLE_BYTES, keep = 1, url_filter.MAX_TABLE_BYTES
        try:
            from pyspark.sql import SparkSession

            url_filter.filter_urls(SparkSession.getActiveSession().createDataFrame([(1, "a")], "page_id long, url string"))
        finally:
            url_filter.MAX_TABLE_BYTES = keep


# Pipeline


def test_pipeline_stages(spark, sf):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    before = {r["doc_id"]: r for r in docs.collect()}
    sizes = [len(before)]
    for name, stage in p.STAGES[:-1]:
        docs = stage(spark, docs, sf).cache()
        assert docs.columns == list(p.COLUMNS)
        sizes.append(docs.count())
    assert sizes[1] < sizes[0] and sizes[2] < sizes[1] and sizes[3] == sizes[2] and sizes[4] >= sizes[3]
    packed = p.STAGES[-1][1](spark, docs, sf)
    assert packed.select("doc_id").distinct().count() == sizes[3]
    assert packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).agg(F.max("n")).first()[0] <= 2048


def test_oracles_of_queries(spark, sf):
    import duckdb

    from density_release.llm.queries import oracle_sql, queries

    db = duckdb.connect()
    for t in ("documents", "embeddings", "pages"):
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    for name, sql in oracle_sql().items():
        out = queries()[name](spark, sf)
        want = db.execute(sql)
        names = [c[0] for c in want.description]
        assert sorted(names) == sorted(out.columns)
        assert sorted(map(repr, (tuple(r[c] for c in names) for r in out.collect()))) == sorted(map(repr, want.fetchall()))


def planted_documents():
    rng = np.random.default_rng(3)
    words = [f"w{i}" for i in range(40)]
    passages = [" ".join(rng.choice(words, 30)) for _ in range(4)]
    rows = [(i, " ".join([*rng.choice(words, 8), passages[i % 4] if i % 3 else "", *rng.choice(words, 8)]) + "\t\u00a0x \n") for i in range(40)]
    return [*rows, (40, None), (41, ""), (42, "too short"), rows[7], (43, rows[7][1]), (44, " ".join(["same"] * 60)), (45, " ".join(["same"] * 20)), (None, passages[1])]


def planted_embeddings():
    rng = np.random.default_rng(4)
    centres = rng.standard_normal((12, 16))
    rows = [(i, (centres[i % 12] + 0.12 * rng.standard_normal(16)).astype(np.float32).tolist(), i % 5 if i % 7 else None) for i in range(300)]
    odd = [(300, None, 1), (301, [0.0] * 16, 1), (302, [float("nan"), *[1.0] * 15], 1), (303, [None, *[1.0] * 15], 1), (304, [], 1), (305, [float("inf"), *[1.0] * 15], 1)]
    copies = [(306, rows[1][1], 1), (307, rows[1][1], 2), (308, [1.0, 2.0], 1), (309, [2.0, 4.0], 1)]
    return [*rows, *odd, *copies]


@pytest.mark.parametrize("name", ["op2_substring_dedup", "op4_embedding_links"])
def test_oracles_on_planted_rows(spark, tmp_path, name):
    import duckdb

    from density_release.llm.queries import oracle_sql, queries

    db = duckdb.connect()
    shapes = {"documents": (planted_documents(), "doc_id long, text string"), "embeddings": (planted_embeddings(), "vec_id long, embedding array<float>, label int")}
    for table, (rows, shape) in shapes.items():
        frame(spark, rows, shape).write.parquet(f"{tmp_path}/{table}.parquet")
        db.execute(f"CREATE VIEW {table} AS SELECT * FROM '{tmp_path}/{table}.parquet/*.parquet'")
    want = db.execute(oracle_sql()[name])
    names = [c[0] for c in want.description]
    got = sorted(map(repr, (tuple(r[c] for c in names) for r in queries()[name](spark, str(tmp_path)).collect())))
    expected = want.fetchall()
    assert got == sorted(map(repr, expected))
    assert sum(r[names.index("n_removed" if name[2] == "2" else "n_links")] > 0 for r in expected) > 20
