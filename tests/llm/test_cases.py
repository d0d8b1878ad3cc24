"""Odd tables, odd pages, lost links and clashing columns: a defined result for each."""

import hashlib
import math
import random
import re
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F
from test_operators import ODD, WORD, frame, groups

from density_release.llm import embedding_links, html_text, license_scan, media_columns, mixing, packing, quality, simhash, substring_dedup, url_filter
from density_release.llm.common import components, shared_dir

# Near copies


def test_large_groups_of_near_copies(spark):
    """Four groups of 150 texts with a few edits each: pairs on both sides of the threshold stand in the same lists."""
    g = random.Random(21)
    rows, linked = [], []
    for k in range(4):
        words = [f"g{k}w{g.randrange(3000)}" for _ in range(200)]
        for _ in range(150):
            w = list(words)
            for at in g.sample(range(200), g.choice((3, 4))):
                w[at] = f"x{g.randrange(10**6)}"
            rows.append(" ".join(w))
    sets = [set(simhash.shingle_hashes(t, 5, True).tolist()) for t in rows]
    for k in range(4):
        linked += [(a, b) for a, b in combinations(range(150 * k, 150 * k + 150), 2) if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_copies(frame(spark, list(enumerate(rows)))).collect()}
    assert len(linked) > 150 and sum(got[a] == got[b] for a, b in linked) >= 0.99 * len(linked)
    want = groups(len(rows), linked)
    assert all(want[got[k]] == want[k] for k in range(len(rows)))


def test_tally_of_shared_bytes():
    g = np.random.default_rng(0)
    x = g.integers(0, 2**63, 500).astype(np.uint64) & g.integers(0, 2**63, 500).astype(np.uint64) & np.uint64(0xFF00FF00FFFF0001)
    assert simhash.shared_bytes(x).tolist() == [sum((int(v) >> 8 * p) & 255 == 0 for p in range(8)) for v in x]


def test_simhash_odd_rows(spark):
    rows = [(1, "a b c d", "s"), (None, "a b c d", "s"), (1, "a b c d", "t"), (7, None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, fp string")
    out = sorted(((r["doc_id"], r["component_id"]) for r in simhash.near_duplicates(docs).collect()), key=str)
    assert out == sorted([(1, 1), (None, 1), (1, 1), (7, 7)], key=str)
    assert sorted(((r["doc_id"], r["component_id"]) for r in simhash.near_copies(docs).collect()), key=str) == out
    assert simhash.near_copies(docs.limit(0)).count() == 0
    with pytest.raises(TypeError):
        simhash.near_duplicates(docs.withColumn("doc_id", F.col("doc_id").cast("string")))
    assert components(spark.createDataFrame([(1, None), (2, 3)], "a long, b long")).count() == 2


# Embeddings


def planted(n=3000, width=48, seed=11):
    """Vectors of many groups: copies of a centre with an angle that puts pairs about the threshold."""
    g = np.random.default_rng(seed)
    centres = g.standard_normal((n // 4, width))
    centres /= np.linalg.norm(centres, axis=1, keepdims=True)
    rows = []
    for k in range(n):
        c = centres[k % len(centres)]
        v = c + g.standard_normal(width) * g.choice((0.01, 0.02, 0.035)) / 1.0
        rows.append((k, [float(x) for x in v.astype(np.float32)], k % len(centres) % 3))
    return rows


def true_links(rows):
    x, lab = np.array([embedding_links.unit(r[1]) for r in rows]), np.array([r[2] for r in rows])
    linked = (x @ x.T >= 0.93) & (lab[:, None] == lab)
    np.fill_diagonal(linked, False)
    return linked


def test_embedding_recall_at_default_parameters(spark):
    rows = planted()
    linked = true_links(rows)
    out = {r["vec_id"]: r for r in embedding_links.link_embeddings(spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")).collect()}
    found = np.array([out[k]["n_links"] for k in range(len(rows))])
    assert linked.sum() > 1500 and (found <= linked.sum(axis=1)).all() and found.sum() >= 0.95 * linked.sum()


def test_every_width_is_compared(spark):
    rows = [(1, [1.0, 0.0], 0), (2, [1.0, 0.0, 0.0], 0), (3, [2.0, 0.01, 0.0], 0), (4, [1.0, 0.0], 0), (5, [3.0, 0.0], 0), (6, [0.0, 1.0], 0), (6, [0.0, 1.0], 0)]
    docs = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").withColumn("n_links", F.lit("clash")).withColumn("leaf", F.lit(1))
    out = sorted((r["vec_id"], r["n_links"], r["component_id"], r["kept"]) for r in embedding_links.link_embeddings(docs).collect())
    assert out == [(1, 2, 1, True), (2, 1, 2, True), (3, 1, 2, False), (4, 2, 1, False), (5, 2, 1, False), (6, 1, 6, True), (6, 1, 6, True)]
    with pytest.raises(TypeError):
        embedding_links.link_embeddings(docs.withColumn("vec_id", F.lit("a")))


def test_two_widths_with_trees(spark):
    rows = planted(700, 24, 3) + [(10_000 + k, v, lab) for k, v, lab in planted(700, 20, 4)]
    out = {r["vec_id"]: r["n_links"] for r in embedding_links.link_embeddings(spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int"), leaf_rows=100).collect()}
    for part in (rows[:700], rows[700:]):
        want = true_links(part).sum()
        assert want > 100 and want >= sum(out[r[0]] for r in part) >= 0.95 * want


# Substrings, packing, mixing


def test_largest_and_null_ids(spark):
    big = (1 << 63) - 1
    docs = [(big, "a b c d e f"), (None, "a b c d e g"), (3, "z a b c d e")]
    out = {r["doc_id"]: r["n_removed"] for r in substring_dedup.dedup_words(frame(spark, docs), 5, substring_dedup.digest_row, "doc_id long, n_words long, n_removed long, kept_sha256 string").collect()}
    assert out == {big: 5, None: 5, 3: 0}
    with pytest.raises(TypeError):
        substring_dedup.repeated_spans(spark.createDataFrame([("a", "b")], "doc_id string, text string"))


def test_clashing_columns_of_rewritten_texts(spark):
    docs = spark.createDataFrame([(1, "a b c d e f", "x", 5), (2, "a b c d e h", "y", 6)], "doc_id long, text string, tag string, changed int")
    out = substring_dedup.rewritten(docs, 5)
    assert out.columns == ["doc_id", "text", "changed", "tag"] and {tuple(r) for r in out.collect()} == {(1, "a b c d e f", False, "x"), (2, "h", True, "y")}
    assert substring_dedup.rewritten(docs.select("doc_id", "text"), 5).count() == 2


def test_packing_with_another_vocabulary(spark, tmp_path):
    from tokenizers import Tokenizer, models, pre_tokenizers

    tok = Tokenizer(models.WordLevel({"one": 0, "two": 1, "[UNK]": 2}, unk_token="[UNK]"))
    tok.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
    path = str(tmp_path / "words.json")
    tok.save(path)
    assert packing.splits_words(packing.vocabulary_path()) and not packing.splits_words(path)
    out = packing.tokenize_pieces(frame(spark, [(1, "one TWO two"), (2, None)]), path, with_ids=True).collect()
    assert {r["doc_id"]: list(r["ids"]) for r in out} == {1: [0, 2, 1, 0], 2: [0]}


def test_packing_hot_length_by_salts(spark):
    from density_release.llm.common import materialize

    pieces = materialize(spark.range(500).select(F.col("id").alias("doc_id"), F.lit(0).alias("piece"), F.lit(0).cast("long").alias("start"), F.lit(700).cast("long").alias("length"), F.lit(0).cast("long").alias("ids_crc32")), "hot")
    for salts in (1, 3, None):
        out = packing.pack(pieces, salts=salts)
        assert out.select("sequence_id", "offset").distinct().count() == 500 and out.select("sequence_id").distinct().count() == 250


def test_null_source_is_apart_from_the_empty_name(spark):
    docs = spark.createDataFrame([(1, "a b c d", None), (2, "a b", ""), (3, "a b c d e f g h", "s")], "doc_id long, text string, source string")
    plan = {r["source"]: r["tokens"] for r in mixing.decisions(docs).collect()}
    assert plan == {"": 4, "=": 2, "=s": 8}
    sizes = spark.createDataFrame([("a", 900), ("b", 90), ("c", 10)], "source string, tokens long")
    for target in (0.1, 0.3, 0.8, 1.05):
        w = [r["weight"] for r in mixing.source_plan(sizes, entropy=target).collect()]
        assert abs(-sum(x * np.log(x) for x in w if x) - target) < 1e-3
    steep = {r["exponent"] for r in mixing.source_plan(sizes, entropy=0.1).collect()}
    assert min(steep) > 1
    assert mixing.mix(docs.limit(0)).count() == 0


# Licences


def test_many_licence_lines_are_scanned_in_order(spark):
    scanner = license_scan.Scanner(license_scan.TEMPLATES)
    line = "Released under the MIT License. "
    hits = scanner.scan(line * 3000)
    assert len([h for h in hits if h[0] == "mit"]) == 3000
    full = license_scan.TEMPLATES["mit-full"]
    assert "mit-full" in {h[0] for h in scanner.scan("Copyright of someone. " + full + " int main() {}")}
    templates = spark.createDataFrame([("own", "you may use this as you like but not sell it"), (None, "x"), ("none", None)], "license string, text string")
    found = license_scan.template_table(templates)
    assert list(found) == ["own"]
    docs = spark.createDataFrame([(1, "We say: you may use this as you like but not sell it.", "clash"), (2, None, None), (2, "", None)], "doc_id long, text string, dice string")
    assert [(r["doc_id"], r["license"], r["dice"]) for r in license_scan.scan_licenses(docs, found).collect()] == [(1, "own", 1.0)]
    assert license_scan.scan_licenses(docs.limit(0)).count() == 0


# Quality


def test_ordinal_fit_against_a_plain_solver():
    """The same penalised likelihood by many small steps from elsewhere ends at the same loss."""
    g = np.random.default_rng(2)
    rows, grades = [], []
    for k in range(240):
        grade = k % 3
        rows.append(np.array(sorted({int(x) for x in g.integers(0, 6, 3)} | ({10 + grade} if g.random() < 0.7 else set())), np.int64))
        grades.append(grade)
    grades = np.array(grades)
    model = quality.fit_ordinal(rows, grades, 3, penalty=0.2, steps=2000, least=1)
    names = sorted({int(f) for r in rows for f in r})
    x = np.array([[float(f in set(r.tolist())) for f in names] for r in rows])
    pens = 0.2 * np.sqrt(x.sum(axis=0)) / len(rows)

    def loss(w, cuts):
        s = x @ w
        p = [quality.logistic(c - s) for c in cuts]
        own = np.where(grades == 0, p[0], np.where(grades == 1, p[1] - p[0], 1 - p[1]))
        return -np.log(np.maximum(own, 1e-12)).mean() + (pens * np.abs(w)).sum()

    w, cuts = g.standard_normal(len(names)) * 0.1, np.array([-0.5, 0.9])
    for k in range(6000):
        grad, e = np.zeros(len(names) + 2), 1e-5
        s = x @ w
        p = [quality.logistic(c - s) for c in cuts]
        d = [q * (1 - q) for q in p]
        own = np.where(grades == 0, p[0], np.where(grades == 1, p[1] - p[0], 1 - p[1]))
        ds = np.where(grades == 0, d[0], np.where(grades == 1, d[1] - d[0], -d[1])) / own
        gw = (x * ds[:, None]).mean(axis=0)
        gc = np.array([-(np.where(grades == 0, d[0], np.where(grades == 1, -d[0], 0)) / own).mean(), -(np.where(grades == 1, d[1], np.where(grades == 2, -d[1], 0)) / own).mean()])
        w = w - 0.5 * gw
        w = np.sign(w) * np.maximum(np.abs(w) - 0.5 * pens, 0)
        cuts = cuts - 0.5 * gc
    mine = loss(np.array([model.weights.get(f, 0.0) for f in names]), model.thresholds)
    assert mine <= loss(w, cuts) + 1e-4


def test_scores_by_brute_force(spark, sf):
    """Every document's score from the model's own weights, feature by feature."""
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = quality.train(docs, labels)
    out = {r["doc_id"]: r for r in quality.scored(docs.withColumn("kept", F.lit("clash")), model).collect()}
    for r in docs.collect():
        words = (r["text"] or "").split()
        found = {f for w in words for f in quality.word_features(w)} | {f for f in quality.Features().of(r["text"]) if words}
        s = sum(model.weights.get(f, 0.0) for f in found)
        tails = [1 / (1 + np.exp(t - s)) for t in model.thresholds]
        assert abs(out[r["doc_id"]]["expected_grade"] - sum(tails)) < 1e-6 and out[r["doc_id"]]["kept"] == (round(tails[-1], 9) >= 0.5)
    again = quality.scored(docs.unionByName(docs), model).groupBy("doc_id").agg(F.count_distinct("good_probability").alias("n"))
    assert again.agg(F.max("n")).first()[0] == 1


# Pages

PROSE = "The river rose through the night and by morning the lower streets of the town stood under water as people carried what they could"


@pytest.mark.parametrize(
    "page, want",
    [
        (f'<article><table><tr><td data-label="Price">{PROSE}</td></tr></table></article>', PROSE),
        ("<article><p>one is here</p><svg/><p>two is here too</p></article>", "one is here\n\ntwo is here too"),
        (f"<article><p>{PROSE}</p><svg><path d=1><p>{PROSE} again</p></article>", f"{PROSE}\n\n{PROSE} again"),
        (f"<article><p>Let <math>x</math> be one. {PROSE}</p><p>See <object>the chart</object>. {PROSE}</p></article>", f"Let x be one. {PROSE}\n\nSee the chart. {PROSE}"),
        (f'<article><p class="link-heavy login-guide">{PROSE}</p></article>', PROSE),
        (f'<article><p>A <svg><title>no</title></svg> mark. {PROSE}</p><div class="ad">Buy now</div><div class="site-footer">us</div></article>', f"A mark. {PROSE}"),
        (f"<article><p>{PROSE}</p><noscript><p>unclosed</article>", f"{PROSE}\n\nunclosed"),
    ],
)
def test_pages_that_lost_text(page, want):
    assert html_text.main_text(page) == want


def test_furniture_is_outvoted_by_the_tree():
    assert html_text.furniture_of("cookie-banner", False) == 1 and html_text.furniture_of("site-footer", False) == 1 and html_text.furniture_of("ad-box", True) == 1
    assert html_text.furniture_of("login-guide", False) == 0.5 and html_text.furniture_of("legal", True) == 0.5 and html_text.furniture_of("legal", False) == 1 and html_text.furniture_of("story", False) == 0


def test_broken_pages_keep_their_paragraphs(spark):
    """Closing tags left out at random: no crash, and every paragraph of the article comes out once and in order."""
    g = random.Random(4)
    for _ in range(60):
        parts, want = ["<nav><a>Home</a></nav><article>"], []
        for k in range(g.randint(1, 6)):
            text = f"{k} {PROSE}"
            want.append(text)
            parts.append(f"<p>{text}" + g.choice(["</p>", "", "<br></p>", "</b></p>", "</p></span>"]) + g.choice(["", "<!-- x -->", "<svg/>", "<svg><path/></svg>", "<img src=x>", "<template>", "<i>"]))
        page = "".join(parts) + g.choice(["</article>", ""])
        assert html_text.main_text(page) == "\n\n".join(want)
    tags = ["<p>", "</p>", "<div class='a", "<svg>", "<script>", "</script>", "<textarea>", "<a href='x>", "<!--", "-->", "&amp;", "&#x;", "<article", "<td data-label=x>", "text ", ">", "\x00"]
    for _ in range(300):
        assert isinstance(html_text.main_text("".join(g.choice(tags) for _ in range(30))), str)
    pages = spark.createDataFrame([(1, "u", f"<article><p>{PROSE}</p></article>", "c")] * 2, "page_id long, url string, html string, text string")
    assert [r["text"] for r in html_text.extract(pages).collect()] == [PROSE, PROSE] and html_text.extract(pages.limit(0)).count() == 0


def test_urls_odd_tables(spark):
    pages = spark.createDataFrame([(1, "http://a.com/en/x"), (1, "http://a.com/en/x")], "page_id long, url string")
    assert [r["verdict"] for r in url_filter.filter_urls(pages).collect()] == ["block", "block"] and url_filter.filter_urls(pages.limit(0)).count() == 0


# Media


def test_media_odd_rows(spark, tmp_path):
    rows = [(1, None), (2, ""), (3, "twice"), (4, "twice"), (4, "twice")]
    frame(spark, rows).write.parquet(str(tmp_path / "documents.parquet"))
    out = media_columns.op3_media_columns(spark, str(tmp_path)).collect()
    assert len(out) == 5 and len({r["media_sha256"] for r in out}) == 2 and {r["n_bytes"] for r in out if r["doc_id"] in (1, 2)} == {0} and {r["payload_bytes"] for r in out} == {64}
    frame(spark, []).write.parquet(str(tmp_path / "none" / "documents.parquet"))
    assert media_columns.op3_media_columns(spark, str(tmp_path / "none")).count() == 0


def test_pages_interleave(spark, sf):
    """Real pages: items in order, positions gapless, several media with captions resolved by digest."""
    pages = spark.read.parquet(f"{sf}/pages.parquet").select("page_id", F.concat(F.lit('<figure><img src="digest:a"><figcaption>first</figcaption></figure>'), "html", F.lit('<img src="digest:b" alt="second"><img src="digest:none">')).alias("html"))
    sequences = media_columns.interleave(pages, "page_id", "html")
    for r in sequences.collect():
        assert [i["pos"] for i in r["items"]] == list(range(len(r["items"]))) and r["items"][0]["digest"] == "a" and r["items"][-1]["digest"] == "none" and any(i["kind"] == "text" for i in r["items"])
    store = media_columns.store_payloads(spark.createDataFrame([("a", bytearray(b"one")), ("b", bytearray(b"two"))], "digest string, payload binary"))
    out = media_columns.resolve(sequences, media_columns.read_features(store)).collect()
    assert len(out) == 3 * pages.count() and {(r["digest"], r["caption"], r["payload_bytes"]) for r in out} == {("a", "first", 64), ("b", "second", 64), ("none", None, None)}


# Pipeline


def test_pipeline_by_brute_force(spark, sf):
    """Each stage's rows from its own input, recomputed in plain Python."""
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    odd = spark.createDataFrame([(10**6 + k, t, "en", None, 0) for k, t in enumerate(ODD)], "doc_id long, text string, lang string, source string, n_chars int")
    odd = odd.select(*(F.col(c).cast(docs.schema[c].dataType) for c in p.COLUMNS))
    docs = docs.select(*p.COLUMNS).unionByName(odd).withColumn("kept", F.lit("clash")).cache()
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    model = quality.train(docs, labels)
    rows = {r["doc_id"]: r for r in docs.collect()}
    kept = {k for k, r in rows.items() if round(model.tails(model.score(quality.Features().of(r["text"])))[-1], 9) >= 0.5}
    one = p.quality_classifier(spark, docs, sf).cache()
    assert {r["doc_id"] for r in one.collect()} == kept

    ids = sorted(kept)
    sets = [set(simhash.shingle_hashes(rows[k]["text"], 5, True).tolist()) for k in ids]
    linked = [(a, b) for a, b in combinations(range(len(ids)), 2) if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]
    left = {ids[k] for k, root in enumerate(groups(len(ids), linked)) if root == k}
    two = p.near_duplicates(spark, one, sf).cache()
    assert {r["doc_id"] for r in two.collect()} == left

    first, want = {}, {}
    for k in sorted(left):
        w = WORD.findall(rows[k]["text"] or "")
        gone = set()
        for i in range(len(w) - 49):
            if first.setdefault(tuple(w[i : i + 50]), k) < k:
                gone |= set(range(i, i + 50))
        want[k] = " ".join(x for i, x in enumerate(w) if i not in gone) if gone else rows[k]["text"] or ""
    three = p.substring_duplicates(spark, two, sf).cache()
    assert {r["doc_id"]: r["text"] for r in three.collect()} == want
    assert all(r["n_chars"] == len(r["text"]) for r in three.collect() if r["text"] != (rows[r["doc_id"]]["text"] or ""))

    four = p.source_mixing(spark, three, sf).cache()
    taken = {}
    for r in four.collect():
        taken[r["doc_id"]] = taken.get(r["doc_id"], 0) + 1
    assert set(taken) == left and max(taken.values()) <= 2
    five = p.best_fit_packing(spark, four, sf).collect()
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.vocabulary_path())
    for k in sorted(left)[::40]:
        n = len(tok.encode(want[k], add_special_tokens=False).ids) + 1
        assert sum(r["length"] for r in five if r["doc_id"] == k) == n * taken[k]
    ends = {}
    for r in sorted(five, key=lambda r: (r["sequence_id"], r["offset"])):
        assert r["offset"] == ends.get(r["sequence_id"], 0)
        ends[r["sequence_id"]] = r["offset"] + r["length"]
    assert max(ends.values()) <= 2048


def test_stages_on_an_empty_table(spark, sf):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(0)
    for _, stage in p.STAGES:
        assert stage(spark, docs, sf).count() == 0
    assert shared_dir(spark) and hashlib and re


@pytest.mark.parametrize("union, subset", [(75, False), (82, True), (400, False)])
def test_sketches_of_similar_sets_stay_close(union, subset):
    """At a similarity of 0.8 sketch bits differ as a binomial's do, so that the bound parts under one pair in 10**9."""
    rng = np.random.default_rng(union)
    both = math.ceil(0.8 * union)
    half = both + (union - both) // 2
    differ = []
    for _ in range(1500):
        h = rng.integers(0, 2**64, union, dtype=np.uint64)
        a, b = (h, h[:both]) if subset else (h[:half], np.concatenate((h[:both], h[half:])))
        differ.append(sum((simhash.fingerprint(simhash.mix64(a, k)) ^ simhash.fingerprint(simhash.mix64(b, k))).bit_count() for k in range(simhash.SKETCH_WORDS)))
    bits = 64 * simhash.SKETCH_WORDS
    p = np.mean(differ) / bits
    assert np.std(differ) < 1.15 * math.sqrt(bits * p * (1 - p)) and max(differ) <= simhash.SKETCH_BITS
    assert sum(math.comb(bits, k) * p**k * (1 - p) ** (bits - k) for k in range(simhash.SKETCH_BITS + 1, bits + 1)) < 1e-9
