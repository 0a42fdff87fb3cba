"""Exact near-duplicate vectors: a metric range join with pivots.

On unit vectors a cosine of at least c is a distance of at most r = sqrt(2 - 2c). Each vector is at home in the cell of
its nearest pivot. For a linked pair x, y with x at home at p, the triangle inequality gives d(y, p) <= d(y, q) + 2r for
y's own pivot q, and the bisector of p and q gives d(y, p)^2 - d(y, q)^2 <= 2 r d(p, q): y is copied to p's cell if both
hold. So a cell has all partners of those at home in it, and cells join independently: everyone at home against
everyone there, by cosine in double precision.

A label starts as one cell. A cell of more than cell_rows at home is split by pivots of its own, again and again, as long as
that saves work; so the number of pivots grows with the rows and follows the data. Pivots travel beside the
rows of their cell, none to the driver. In a cell, vectors are dealt by their distance to its pivot into rings as wide
as r, and rings into blocks of bounded size; only blocks of the same or neighbouring rings meet.

Equal vectors of a label are one class before the join; degrees count their members. Vectors link only under equal,
non-null labels and equal numbers of dimensions. Null, empty and zero vectors and those with null or non-finite
components link with nothing. Rows with a null id get a null component. A repeated id counts as one more vector.
Columns other than those named aren't read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copart.llm.common import components, ship_package, small, staged, table

LEAST = 0.98
#: Classes at home in a cell that stays whole, pivots of a cell that is split, rows they are chosen from (about), rows of
#: a block, comparisons that a row in a cell costs beside its own, and the share of a cell's cost that a split may have.
CELL_ROWS, PIVOTS, CHOICE, BLOCK, ROW_COST, SAVES = 2000, 16, 256, 4000, 500, 0.5
#: Cells (some hundred bytes each) and cells with pivots (some ten kilobytes) that are broadcast at most.
CELLS, PIVOT_CELLS = 100_000, 2000
_SLACK = 1e-9


def choose_pivots(vectors: np.ndarray, n: int = PIVOTS) -> np.ndarray:
    """Farthest-first among a few unit vectors."""
    if not len(vectors):
        return vectors
    chosen, near = [0], np.full(len(vectors), np.inf)
    while len(chosen) < min(n, len(vectors)):
        near = np.minimum(near, np.linalg.norm(vectors - vectors[chosen[-1]], axis=1))
        if near.max() <= 0:
            break
        chosen.append(int(near.argmax()))
    return vectors[chosen]


def matrix(column: pa.Array, dims: int) -> np.ndarray:
    x = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dims)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def cells(unit: np.ndarray, pivots: np.ndarray, radius: float) -> tuple[np.ndarray, np.ndarray]:
    """Home of each vector, and which cells (rows by pivots) it belongs to."""
    far = np.sqrt(np.maximum(0, 2 - 2 * np.clip(unit @ pivots.T, -1, 1)))
    home = far.argmin(1)
    own = far[np.arange(len(unit)), home][:, None]
    between = np.linalg.norm(pivots[:, None] - pivots[None], axis=2)[home]
    member = (far <= own + 2 * radius + _SLACK) & (far**2 - own**2 <= 2 * radius * between + _SLACK)
    member[np.arange(len(unit)), home] = True
    return home, member


def smallest_reachable(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    label = np.arange(n)
    while True:
        was = label.copy()
        least = np.minimum(label[a], label[b])
        np.minimum.at(label, a, least)
        np.minimum.at(label, b, least)
        label = label[label]
        if (was == label).all():
            return label


def _choose(rows: pa.Table) -> pa.Table:
    """A cell's pivots in a row, from some of those at home there."""
    x = choose_pivots(matrix(rows["vector"].combine_chunks(), rows["dims"][0].as_py()))
    return rows.select(["label", "dims", "cell"]).slice(0, 1).append_column("pivots", pa.array([x.ravel().tolist()], pa.list_(pa.float64())))


def _assign(batches, radius: float):
    """Runs of a cell's pivots and then its rows, dealt to the cells of the pivots."""
    key, pivots = None, None
    for b in batches:
        marks = list(zip(*(b.column(c).to_pylist() for c in ("label", "dims", "cell", "salt")), strict=True))
        begin = 0
        while begin < len(b):
            end = begin + 1
            while end < len(b) and marks[end] == marks[begin]:
                end += 1
            run, begin = b.slice(begin, end - begin), end
            if marks[end - 1] != key:
                key, dims = marks[end - 1], marks[end - 1][1]
                pivots, run = matrix(run.column("pivots").slice(0, 1), dims), run.slice(1)
            if not len(run):
                continue
            unit = matrix(run.column("vector"), dims)
            own, member = cells(unit, pivots, radius)
            at, part = np.nonzero(member)
            out = run.take(pa.array(at))
            home = out.column("home").to_numpy(zero_copy_only=False) & (own[at] == part)
            far = np.linalg.norm(unit[at] - pivots[part], axis=1)
            yield pa.RecordBatch.from_arrays([out.column("label"), out.column("dims"), pa.array(key[2] * PIVOTS + part + 1), out.column("cell"), pa.array(home), out.column("rep"), out.column("n"), pa.array(far), out.column("vector")], names=["label", "dims", "cell", "parent", "home", "rep", "n", "far", "vector"])


def _join_block(rows: pa.Table, least: float) -> pa.Table:
    side = rows["side"].to_numpy()
    rep, n = rows["rep"].to_numpy(), rows["n"].to_numpy()
    x = matrix(rows["vector"].combine_chunks(), rows["dims"][0].as_py())
    homes, others = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    got_a, got_b = [], []
    for at in range(0, len(homes), 512):
        i, j = np.nonzero(x[homes[at : at + 512]] @ x[others].T >= least)
        got_a.append(homes[at + i])
        got_b.append(others[j])
    a, b = (np.concatenate(v) if v else np.zeros(0, np.int64) for v in (got_a, got_b))
    other = rep[a] != rep[b]
    a, b = a[other], b[other]
    nodes, place = np.unique(rep, return_inverse=True)
    degree = np.bincount(place[a], weights=n[b], minlength=len(nodes)).astype(np.int64)
    root = smallest_reachable(len(nodes), place[a], place[b])
    hung, linked = np.flatnonzero(root != np.arange(len(nodes))), np.flatnonzero(degree)
    return pa.table({
        "a": pa.array(np.concatenate([nodes[hung], nodes[linked]])), "b": pa.array(np.concatenate([nodes[root[hung]], nodes[linked]])),
        "degree": pa.array(np.concatenate([np.zeros(len(hung), np.int64), degree[linked]])),
    })


def _split(placed: DataFrame, radius: float, cell_rows: int) -> DataFrame:
    """Cells (label, dims, cell, home, rep, n, far, vector) split as long as they are large and it saves comparisons."""
    key = ["label", "dims", "cell"]
    names = [*key, "home", "rep", "n", "far", "vector"]
    inner = dict(placed.dtypes)["vector"]
    done = None
    while True:
        sizes = placed.groupBy(*key).agg(F.sum(F.col("home").cast("long")).alias("homes"), F.count(F.lit(1)).alias("all"))
        large = small(staged(sizes.filter(F.col("homes") > cell_rows)), CELLS)
        if large.isEmpty():
            return placed if done is None else done.union(placed)
        rest = placed.join(large, key, "left_anti").select(*names)
        rows = placed.join(large, key)
        some = rows.filter(F.col("home") & (F.pmod(F.xxhash64("rep", "cell"), F.ceil(F.col("homes") / F.lit(CHOICE))) == 0)).select(*key, "vector")
        pivots = small(staged(some.groupBy(*key).applyInArrow(_choose, "label string, dims int, cell long, pivots array<double>")), PIVOT_CELLS)
        salts = F.ceil(F.col("all") / F.lit(BLOCK))
        lead = pivots.join(large, key).select(*key, F.explode(F.sequence(F.lit(0).cast("long"), salts - 1)).alias("salt"), F.lit(0).alias("kind"), "pivots", F.lit(None).cast("boolean").alias("home"), F.lit(None).cast("long").alias("rep"), F.lit(None).cast("long").alias("n"), F.lit(None).cast(inner).alias("vector"))
        rows = rows.join(pivots.select(*key), key, "left_semi")
        body = rows.select(*key, F.pmod(F.xxhash64("rep"), salts).alias("salt"), F.lit(1).alias("kind"), F.lit(None).cast("array<double>").alias("pivots"), "home", "rep", "n", "vector")
        met = lead.union(body).repartition(*key, "salt").sortWithinPartitions(*key, "salt", "kind")
        dealt = staged(met.mapInArrow(lambda it: _assign(it, radius), f"label string, dims int, cell long, parent long, home boolean, rep long, n long, far double, vector {inner}"))
        after = dealt.groupBy("label", "dims", "parent", "cell").agg(F.sum(F.col("home").cast("double")).alias("h"), F.count(F.lit(1)).alias("m")).groupBy("label", "dims", F.col("parent").alias("cell")).agg(F.sum((F.col("h") + ROW_COST) * F.col("m")).alias("after"))
        good = small(staged(large.join(after, key).filter(F.col("after") <= SAVES * (F.col("homes") + ROW_COST) * F.col("all")).select(*key)), CELLS)
        kept = placed.join(small(staged(large.join(good, key, "left_anti")), CELLS), key, "left_semi").select(*names)
        done = rest.union(kept) if done is None else done.union(rest).union(kept)
        done, placed = staged(done), dealt.join(good.withColumnRenamed("cell", "parent"), ["label", "dims", "parent"], "left_semi").select(*names)


def near_duplicates(df: DataFrame, least: float = LEAST, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", cell_rows: int = CELL_ROWS) -> DataFrame:
    """(vec_id, n_links, component_id, kept) of every row."""
    spark = df.sparkSession
    ship_package(spark)
    radius = float(np.sqrt(max(0.0, 2 - 2 * least)))
    rows = df.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).alias("vector"), F.col(label_col).alias("label"))
    sound = F.col("vec_id").isNotNull() & F.col("label").isNotNull() & F.col("vector").isNotNull()
    sound &= F.forall("vector", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists("vector", lambda v: v != 0)
    sound = F.coalesce(sound, F.lit(False))
    classes = rows.filter(sound).groupBy("label", "vector").agg(F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("n"))
    classes = staged(classes.select("label", F.size("vector").alias("dims"), "rep", "n", "vector"))

    key = ["label", "dims", "cell"]
    placed = _split(classes.select(F.col("label").cast("string").alias("label"), "dims", F.lit(0).cast("long").alias("cell"), F.lit(True).alias("home"), "rep", "n", F.lit(0.0).alias("far"), "vector"), radius, cell_rows)

    placed = placed.withColumn("ring", F.floor(F.col("far") / F.lit(radius * (1 + 1e-6) + _SLACK)).cast("int"))
    blocks = lambda rows: F.ceil(rows / F.lit(BLOCK)).cast("int")
    rings = placed.groupBy(*key, "ring").agg(blocks(F.sum(F.col("home").cast("int"))).alias("homes"), blocks(F.count(F.lit(1))).alias("all"))
    rings = rings.groupBy(*key).agg(F.collect_list(F.struct("ring", "homes")).alias("homes"), F.collect_list(F.struct("ring", "all")).alias("alls"))  # some 2 / r rings
    placed = placed.join(small(staged(rings.select(*key, F.map_from_entries("homes").alias("homes"), F.map_from_entries("alls").alias("alls"))), CELLS), key)
    near = lambda name: F.explode(F.sequence(F.col("ring") - 1, F.col("ring") + 1)).alias(name)
    left = placed.filter("home").select(*key, F.col("ring").alias("r"), F.pmod(F.xxhash64("rep"), F.col("homes")[F.col("ring")]).cast("int").alias("h"), near("s"), "alls", "rep", "n", "vector")
    left = left.filter(F.col("alls")[F.col("s")] > 0).select(*key, "r", "h", "s", F.explode(F.sequence(F.lit(0), F.col("alls")[F.col("s")] - 1)).alias("o"), F.lit(0).alias("side"), "rep", "n", "vector")
    right = placed.select(*key, near("r"), F.col("ring").alias("s"), F.pmod(F.xxhash64("rep", F.lit(1)), F.col("alls")[F.col("ring")]).cast("int").alias("o"), "homes", "rep", "n", "vector")
    right = right.filter(F.col("homes")[F.col("r")] > 0).select(*key, "r", F.explode(F.sequence(F.lit(0), F.col("homes")[F.col("r")] - 1)).alias("h"), "s", "o", F.lit(1).alias("side"), "rep", "n", "vector")
    found = staged(left.union(right).groupBy(*key, "r", "h", "s", "o").applyInArrow(lambda t: _join_block(t, least), "a long, b long, degree long"))

    degree = found.filter("a = b").groupBy(F.col("a").alias("rep")).agg(F.sum("degree").alias("__degree"))
    component = components(found.filter("a <> b").select("a", "b")).select(F.col("node").alias("rep"), F.col("component").alias("__component"))
    told = classes.join(degree, "rep", "left").join(component, "rep", "left")
    told = told.select("label", "vector", (F.coalesce("__degree", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("__component", "rep").alias("component_id"))
    linked = rows.filter(sound).join(told, ["label", "vector"]).select("vec_id", "n_links", "component_id")
    alone = rows.filter(~sound).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.union(alone).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False)))


def op10_embedding_dedup(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


ORACLE = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), links AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_cosine_similarity(a.e, b.e) >= 0.98
), reach AS (
  SELECT vec_id AS a, vec_id AS b FROM embeddings
  UNION
  SELECT reach.a, links.b FROM reach JOIN links ON reach.b = links.a
), low AS (SELECT a, min(b) AS component_id FROM reach GROUP BY a), degree AS (SELECT a, count(*) AS n FROM links GROUP BY a)
SELECT low.a AS vec_id, coalesce(degree.n, 0)::BIGINT AS n_links, component_id, low.a = component_id AS kept
FROM low LEFT JOIN degree ON degree.a = low.a
"""
