"""Embedding near-duplicates: a forest of random-projection trees with spill overlap.

Every tree splits the unit vectors by random directions at the median; rows near a split go to both sides. Split points are
fitted on a bounded sample; directions come from a seed, so a tree is only its array of split points. Every row is then
routed through every tree and compared within its leaves, for its own label only. Leaves that outgrow a task's matrix are
compared whole as well, two blocks of rows a task. Vectors of different widths never meet. Pairs are verified by cosine in double precision. A pair that shares several leaves is counted in the smallest of them, known from the leaf lists that the rows carry, so neither pairs
nor their counts are ever gathered across trees.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from density_release.llm.common import columns_of, components, group_batches, long_ids, map_batches, materialize, table
from density_release.llm.simhash import Forest

#: Rows that trees are fitted on: a few for each leaf, within these bounds.
SAMPLE_ROWS, MOST_SAMPLED, SAMPLED_PER_LEAF = 20_000, 100_000, 32
#: So many of the commonest widths have trees; vectors of others are compared whole, label by label.
WIDTHS = 16
TREES, LEAF_ROWS, SPILL, SEED = 12, 512, 0.02, 20240229
GROUP_ROWS = 8_192


def unit(vector) -> np.ndarray | None:
    """The vector in double precision at length one; None if it is null, empty, zero or holds null or non-finite components."""
    if not vector or any(x is None for x in vector):
        return None
    x = np.asarray(vector, np.float64)
    top = np.abs(x).max()
    if not np.isfinite(x).all() or top == 0:
        return None
    x = x / top
    return x / np.sqrt(x @ x)


def directions(tree: int, depth: int, width: int, seed: int = SEED) -> np.ndarray:
    """One random unit direction for each level of a tree; nodes of a level differ in their split points."""
    g = np.random.default_rng((seed, tree, width)).standard_normal((depth, width))
    return g / np.linalg.norm(g, axis=1, keepdims=True)


def fit_trees(sample: np.ndarray, depth: int, trees: int = TREES, seed: int = SEED) -> np.ndarray:
    """Split points ``(trees, 2**depth)``, node k's at index k (root 1); each node splits its sample at the median."""
    cuts = np.zeros((trees, 1 << depth))
    for t in range(trees):
        p = sample @ directions(t, depth, sample.shape[1], seed).T if depth else None
        node = np.ones(len(sample), np.int64)
        for level in range(depth):
            for k in range(1 << level, 2 << level):
                own = p[node == k, level]
                cuts[t, k] = np.median(own) if len(own) else cuts[t, k // 2] if level else 0.0
            node = 2 * node + (p[:, level] > cuts[t, node])
    return cuts


def leaves(x: np.ndarray, cuts: np.ndarray, depth: int, spill: float = SPILL, seed: int = SEED) -> list[np.ndarray]:
    """For each row of unit vectors the sorted numbers of its leaves over all trees."""
    rows, codes = [], []
    for t in range(len(cuts)):
        p = x @ directions(t, depth, x.shape[1], seed).T if depth else np.zeros((len(x), 0))
        row, node = np.arange(len(x)), np.ones(len(x), np.int64)
        for level in range(depth):
            gap = p[row, level] - cuts[t, node]
            left, right = gap <= spill, gap > -spill
            row, node = np.concatenate((row[left], row[right])), np.concatenate((2 * node[left], 2 * node[right] + 1))
        rows.append(row)
        codes.append((t << depth) + node - (1 << depth))
    row, code = np.concatenate(rows), np.concatenate(codes)
    order = np.lexsort((code, row))
    return np.split(code[order], np.flatnonzero(np.diff(row[order])) + 1) if len(x) else []


def _compare(threshold: float):
    def step(t):
        weight, lists = t["copies"].to_numpy(), t["leaves"].to_pylist()
        vec, label, leaf, low, high, block, width = (t[k].to_numpy() for k in ("rep", "label", "leaf", "low", "high", "block", "width"))
        stored = t["v"].to_pylist()
        n, forest, links = len(vec), Forest(len(vec)), np.zeros(len(vec), np.int64)
        wide = max(map(len, lists))
        own = np.full((n, wide), -1, np.int64)
        for i, v in enumerate(lists):
            own[i, : len(v)] = v
        order = np.lexsort((vec, high, low, label, leaf, width))
        cuts = np.flatnonzero(np.any([np.diff(v[order]) != 0 for v in (leaf, label, low, high, width)], axis=0)) + 1
        for group in np.split(order, cuts):
            here, whole = int(leaf[group[0]]), low[group[0]] == high[group[0]]
            left = group[block[group] == low[group]]
            right = left if whole else group[block[group] == high[group]]
            xl = np.array([np.frombuffer(stored[k], np.float64) for k in left])
            xr = xl if whole else np.array([np.frombuffer(stored[k], np.float64) for k in right])
            for i in range(0, len(left), 512):
                others = right[i:] if whole else right
                p, q = np.nonzero(xl[i : i + 512] @ (xr[i:] if whole else xr).T >= threshold)
                if whole:
                    p, q = p[p < q], q[p < q]
                a, b = left[i + p], others[q]
                for j in range(0, len(a), 1 << 16):
                    c, d = a[j : j + (1 << 16)], b[j : j + (1 << 16)]
                    earlier = np.zeros(len(c), bool)
                    for k in range(wide):
                        v = own[c, k]
                        use = (v >= 0) & (v < here) & ~earlier
                        if use.any():
                            earlier[use] = (own[d[use]] == v[use, None]).any(axis=1)
                    c, d = c[~earlier], d[~earlier]
                    np.add.at(links, c, weight[d])
                    np.add.at(links, d, weight[c])
                    if len(c) > n:  # most pairs of a dense group are joined already
                        top = np.array(forest.up)
                        while (top[top] != top).any():
                            top = top[top]
                        c, d = c[top[c] != top[d]], d[top[c] != top[d]]
                    for y, z in zip(c.tolist(), d.tolist()):
                        forest.join(y, z)
        some = np.flatnonzero(links)
        a, b = (np.array(v, np.int64) for v in (zip(*forest.edges) if forest.edges else ((), ())))
        none = [None] * len(a)
        return {"rep": [*vec[some].tolist(), *none], "n": [*links[some].tolist(), *none], "a": [*[None] * len(some), *vec[a].tolist()], "b": [*[None] * len(some), *vec[b].tolist()]}

    return step


def link_embeddings(vectors: DataFrame, threshold: float = 0.93, trees: int = TREES, leaf_rows: int = LEAF_ROWS, spill: float = SPILL, sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    """One row for each row of ``vectors(vec_id, embedding, label)``: ``vec_id, n_links, component_id, kept``.

    Pairs of equal label (not null) and width with cosine of at least ``threshold`` are linked. Null, empty, zero or non-finite
    vectors and null labels link with nothing. Equal vectors of a label are one class with their number as weight, so copies cost
    one row; rows that repeat a ``vec_id`` are vectors of their own that share its name. ``vec_id`` must be a whole number; other
    columns are left out. Trees of the ``WIDTHS`` commonest widths are fitted on ``sample_rows`` rows, or ``SAMPLED_PER_LEAF`` for
    each leaf, ``MOST_SAMPLED`` at most, chosen by hash; every row is indexed, and rarer widths are compared whole.
    """
    spark = vectors.sparkSession
    long_ids(vectors, "vec_id")
    raw = vectors.select("vec_id", "label", "embedding")

    def to_unit(batch):
        out = []
        for vec_id, label, e in zip(batch["vec_id"], batch["label"], batch["embedding"]):
            x = unit(e) if label is not None else None
            out.append((vec_id, label, None if x is None else x.tobytes(), None if x is None else len(x)))
        return columns_of(out, ("vec_id", "label", "v", "width"))

    kinds = dict(raw.dtypes)
    units = materialize(map_batches(raw, lambda: to_unit, f"vec_id {kinds['vec_id']}, label {kinds['label']}, v binary, width int"), "units")
    good = units.where("v IS NOT NULL")
    classes = materialize(good.groupBy("label", "v").agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies"), F.min("width").alias("width")), "vector-classes")
    n, fitted = classes.count(), {}
    for r in classes.groupBy("width").count().where(F.col("count") > leaf_rows).orderBy(F.desc("count"), "width").limit(WIDTHS).collect():
        rows = max(sample_rows, min(MOST_SAMPLED, SAMPLED_PER_LEAF * r["count"] // leaf_rows))
        sample = classes.where(F.col("width") == r["width"]).select("v").orderBy(F.xxhash64("v"), "v").limit(rows).collect()
        depth = min(int(np.ceil(np.log2(r["count"] / leaf_rows))), max(0, int(np.log2(max(1, len(sample) / 8)))))
        fitted[r["width"]] = depth, fit_trees(np.array([np.frombuffer(x["v"], np.float64) for x in sample]), depth, trees)
    shared = spark.sparkContext.broadcast(fitted)  # at most widths x trees x sampled rows / 8 numbers

    def route(batch):
        found: list = [[0]] * len(batch["v"])  # a width without trees is one leaf
        for w in set(batch["width"]) & set(shared.value):
            at, (depth, cuts) = [k for k, own in enumerate(batch["width"]) if own == w], shared.value[w]
            for k, own in zip(at, leaves(np.array([np.frombuffer(batch["v"][k], np.float64) for k in at]), cuts, depth, spill)):
                found[k] = own.tolist()
        return {**{k: batch[k] for k in ("rep", "label", "copies", "width", "v")}, "leaves": found}

    routed = materialize(map_batches(classes, lambda: route, f"rep {kinds['vec_id']}, label {kinds['label']}, copies long, width int, v binary, leaves array<long>"), "routed-vectors")
    placed = routed.withColumn("leaf", F.explode("leaves"))
    # a group of more rows than a task's matrix takes is dealt in blocks: a task for each two blocks, and for each block by itself
    sizes = placed.groupBy("leaf", "label", "width").count().where(F.col("count") > GROUP_ROWS)
    large = materialize(sizes.select("leaf", "label", "width", "count", F.ceil(F.col("count") / GROUP_ROWS).cast("int").alias("blocks")), "large-groups")
    dealt = trees * n + (large.agg(F.sum(F.col("count") * F.col("blocks"))).first()[0] or 0)
    placed = placed.join(large.drop("count"), ["leaf", "label", "width"], "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    placed = placed.withColumn("block", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    placed = placed.withColumn("low", F.least("block", "other")).withColumn("high", F.greatest("block", "other")).drop("blocks", "other")
    placed = placed.withColumn("shard", F.pmod(F.xxhash64("leaf", "label", "width", "low", "high"), F.lit(max(1, dealt // 20_000))))
    found = materialize(group_batches(placed, "shard", _compare(threshold), "rep long, n long, a long, b long"), "embedding-links")
    counts = found.where("rep IS NOT NULL").groupBy("rep").agg(F.sum("n").alias("n"))
    parts = components(found.where("a IS NOT NULL").select("a", "b"))
    known = classes.join(counts, "rep", "left").join(parts, classes["rep"] == parts["node"], "left")
    known = known.select("label", "v", (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    out = units.join(known, ["label", "v"], "left")
    component = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), (F.col("vec_id") == component).alias("kept"))


def op4_embedding_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return link_embeddings(table(spark, sf_dir, "embeddings"))


QUERIES = {"op4_embedding_links": op4_embedding_links}
ORACLES = {
    "op4_embedding_links": """
WITH RECURSIVE every AS (
  SELECT row_number() OVER () AS row_id, vec_id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings),
good AS (
  SELECT row_id, vec_id, label, CASE WHEN len(v) > 0 AND len(list_filter(v, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(v, lambda x: x <> 0)) > 0 THEN list_transform(v, lambda x: coalesce(x, 0.0)) ELSE [] END AS v FROM every),
pairs AS (
  SELECT a.row_id AS row_id, a.vec_id AS a, b.vec_id AS b FROM good a JOIN good b ON a.label = b.label AND a.row_id <> b.row_id
  WHERE CASE WHEN len(a.v) = len(b.v) AND len(a.v) > 0 THEN list_cosine_similarity(a.v, b.v) >= 0.93 END),
reached AS (SELECT a AS vec_id, a AS other FROM pairs UNION SELECT r.vec_id, p.b FROM reached r JOIN pairs p ON r.other = p.a),
smallest AS (SELECT vec_id, min(other) AS smallest FROM reached GROUP BY vec_id),
linked AS (SELECT row_id, count(*) AS n FROM pairs GROUP BY row_id)
SELECT e.vec_id, coalesce(n, 0) AS n_links, coalesce(smallest, e.vec_id) AS component_id, coalesce(smallest, e.vec_id) = e.vec_id AS kept
FROM every e LEFT JOIN linked USING (row_id) LEFT JOIN smallest s ON e.vec_id = s.vec_id
"""
}
