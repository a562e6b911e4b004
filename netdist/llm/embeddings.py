"""Embedding near-duplicates by an epsilon grid order join.

Unit vectors of cosine >= c are at most eps = sqrt(2 - 2c) apart, and so are their projections on
any orthonormal directions. Vectors are ordered by grid cells of side eps on the leading principal
directions (fitted on a bounded sample; they steer the order, never the result) and cut into
sequence blocks. Block pairs of one label are joined unless their bounding boxes are provably
farther than eps apart; inside a pair, intervals are halved recursively with the same test, and
what is left is compared exactly in double precision.

Equal vectors are one class with a weight, so a vector that holds a third of the rows is one row.
A label that holds a third of them is many blocks; no task holds more than two. Block pairs come
from an equi-join on cells of the first two directions, not from a cross join.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, functions as F

from netdist.llm.common import components, stored, table

COSINE = 0.98
DIRECTIONS, BLOCK_ROWS, LEAF_ROWS = 4, 1024, 128
#: Leading directions on whose cells blocks meet: at most 11 cells each, as they are 0.2 wide or wider.
MEETING = 2
#: Vectors on which the principal directions are fitted.
MOST_SAMPLE = 20_000
_BLOCK = "block long, label string, dim int, reps binary, weights binary, data binary, places binary, low array<double>, high array<double>"


def principal_directions(classes: DataFrame, k: int = DIRECTIONS) -> dict[int, np.ndarray]:
    """Orthonormal directions by dimension; the axes where the sample has none of that dimension."""
    total = classes.count()
    part = classes if total <= MOST_SAMPLE else classes.where(F.pmod(F.xxhash64("vector"), F.lit(1 << 20)) < int((1 << 20) * MOST_SAMPLE / total))
    by: dict[int, list] = {}
    for r in part.select("vector").limit(MOST_SAMPLE).collect():
        v = np.array(r.vector, dtype=float)
        by.setdefault(len(v), []).append(v / np.linalg.norm(v))
    return {d: np.linalg.eigh(np.cov(np.array(v).T).reshape(d, d))[1][:, ::-1][:, : min(k, d)] for d, v in by.items() if len(v) > 1}


def _gap(low_a, high_a, low_b, high_b) -> float:
    """Least squared distance between two boxes."""
    g = np.maximum(0, np.maximum(low_a - high_b, low_b - high_a))
    return float(g @ g)


def interval_join(a, b, same: bool, cosine: float, emit) -> None:
    """Recursive join of two sequence intervals; each is (unit vectors, places, first position)."""
    eps2 = 2 - 2 * cosine + 1e-9
    work = [(0, len(a[0]), 0, len(b[0]))]
    while work:
        a0, a1, b0, b1 = work.pop()
        pa_, pb = a[1][a0:a1], b[1][b0:b1]
        if not len(pa_) or not len(pb) or (same and b1 <= a0) or _gap(pa_.min(0), pa_.max(0), pb.min(0), pb.max(0)) > eps2:
            continue
        if max(a1 - a0, b1 - b0) <= LEAF_ROWS:
            i, j = np.nonzero(a[0][a0:a1] @ b[0][b0:b1].T >= cosine)
            i, j = i + a0, j + b0
            if same:
                i, j = i[i < j], j[i < j]
            if len(i):
                emit(i, j)
        else:
            am = (a0 + a1) // 2 if a1 - a0 > LEAF_ROWS else a1
            bm = (b0 + b1) // 2 if b1 - b0 > LEAF_ROWS else b1
            work += [(x0, x1, y0, y1) for x0, x1 in {(a0, am), (am, a1)} for y0, y1 in {(b0, bm), (bm, b1)}]


def near_duplicates(rows: DataFrame, cosine: float = COSINE) -> DataFrame:
    """vec_id, n_links, component_id, kept for each row (vec_id, embedding, label).

    Null labels, null, empty or zero vectors and vectors with null or non-finite components link
    with nothing and keep their own component. Vectors of different dimension never link. Repeated
    vectors link with each other, rows of one id too. A row without an id links with nothing and is
    kept. An empty table gives no rows; extra columns are not looked at.
    """
    spark = rows.sparkSession
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))
    all_rows = rows.select("vec_id", F.col("label").cast("string").alias("label"), F.col("embedding").cast("array<double>").alias("vector"))
    good = F.col("vec_id").isNotNull() & F.col("label").isNotNull() & F.col("vector").isNotNull() & F.forall("vector", finite) & F.exists("vector", lambda x: x != 0)
    flagged = all_rows.withColumn("good", F.coalesce(good, F.lit(False)))
    classes = stored(flagged.where("good").groupBy("label", "vector").agg(F.min("vec_id").alias("rep"), F.count("*").alias("weight")), "vector-classes")
    directions = spark.sparkContext.broadcast(principal_directions(classes))
    eps = max(math.sqrt(2 - 2 * cosine), 1e-6)
    wide = 1.001 * max(eps, 0.2)

    def place(v: np.ndarray) -> np.ndarray:
        d = directions.value.get(v.shape[1])
        return v @ d if d is not None else v[:, :DIRECTIONS]

    def cells(batches):
        for batch in batches:
            out = []
            for v in batch.column(1).to_pylist():
                u = np.array([v])
                p = np.floor(place(u / np.abs(u).max() / np.linalg.norm(u / np.abs(u).max()))[0] / eps)
                out.append([int(x) for x in p] + [0] * (DIRECTIONS - len(p)))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([len(v) for v in batch.column(1).to_pylist()], pa.int32()), *(pa.array([c[k] for c in out], pa.int32()) for k in range(DIRECTIONS))], names=[*batch.schema.names, "dim", *(f"c{k}" for k in range(DIRECTIONS))])

    keyed = classes.select("label", "vector", "rep", "weight").mapInArrow(cells, "label string, vector array<double>, rep long, weight long, dim int, " + ", ".join(f"c{k} int" for k in range(DIRECTIONS)))
    order = ["label", "dim", *(f"c{k}" for k in range(DIRECTIONS)), "rep"]

    def cut(batches):
        number, held = TaskContext.get().partitionId() << 32, []

        def block(part):
            x = np.array([r["vector"] for r in part])
            u = x / np.abs(x).max(1, keepdims=True)
            u /= np.linalg.norm(u, axis=1, keepdims=True)
            p = place(u)
            return {"block": number, "label": part[0]["label"], "dim": part[0]["dim"], "reps": np.array([r["rep"] for r in part], "<i8").tobytes(), "weights": np.array([r["weight"] for r in part], "<i8").tobytes(), "data": u.tobytes(), "places": p.tobytes(), "low": p.min(0).tolist(), "high": p.max(0).tolist()}

        for batch in batches:
            for r in batch.select(["label", "dim", "vector", "rep", "weight"]).to_pylist():
                if held and (len(held) == BLOCK_ROWS or (held[0]["label"], held[0]["dim"]) != (r["label"], r["dim"])):
                    yield pa.RecordBatch.from_pylist([block(held)], schema=schema)
                    number, held = number + 1, []
                held.append(r)
        if held:
            yield pa.RecordBatch.from_pylist([block(held)], schema=schema)

    kinds = {"long": pa.int64(), "int": pa.int32(), "string": pa.string(), "binary": pa.binary(), "array<double>": pa.list_(pa.float64())}
    schema = pa.schema([(x.split()[0], kinds[x.split()[1]]) for x in _BLOCK.split(", ")])
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    blocks = stored(keyed.repartitionByRange(tasks, *order).sortWithinPartitions(*order).mapInArrow(cut, _BLOCK), "vector-blocks")

    # a pair of blocks meets in each cell that both reach on the first directions, and counts in the first such cell
    first = lambda box, k: F.floor(F.coalesce(F.try_element_at(box, F.lit(k + 1)), F.lit(0.0)) / wide)
    side = blocks.select("block", "label", "dim", "low", "high", *(first("low", k).alias(f"c{k}") for k in range(MEETING)), *(first("high", k).alias(f"d{k}") for k in range(MEETING)))
    left = side.select("label", "dim", F.col("block").alias("i"), F.col("low").alias("low_i"), F.col("high").alias("high_i"), *(F.col(f"c{k}").alias(f"from_i{k}") for k in range(MEETING)), *(F.sequence(f"c{k}", f"d{k}").alias(f"cell{k}") for k in range(MEETING)))
    right = side.select("label", "dim", F.col("block").alias("j"), F.col("low").alias("low_j"), F.col("high").alias("high_j"), *((F.col(f"c{k}") - 1).alias(f"from_j{k}") for k in range(MEETING)), *(F.sequence(F.col(f"c{k}") - 1, F.col(f"d{k}") + 1).alias(f"cell{k}") for k in range(MEETING)))
    for k in range(MEETING):
        left, right = left.withColumn(f"cell{k}", F.explode(f"cell{k}")), right.withColumn(f"cell{k}", F.explode(f"cell{k}"))
    gap = F.aggregate(F.zip_with(F.zip_with("low_i", "high_j", lambda x, y: x - y), F.zip_with("low_j", "high_i", lambda x, y: x - y), lambda x, y: F.greatest(F.lit(0.0), x, y)), F.lit(0.0), lambda s, g: s + g * g)
    once = [F.col(f"cell{k}") == F.greatest(f"from_i{k}", f"from_j{k}") for k in range(MEETING)]
    meeting = left.join(right, ["label", "dim", *(f"cell{k}" for k in range(MEETING))]).where((F.col("i") <= F.col("j")) & (gap <= eps * eps + 1e-9))
    for test in once:
        meeting = meeting.where(test)
    pairs = stored(meeting.select("i", "j"), "vector-block-pairs")

    carried = blocks.select(F.col("block").alias("k"), "dim", "reps", "weights", "data", "places")
    sides = pairs.select("i", "j", F.explode(F.array("i", "j")).alias("k")).distinct().join(carried, "k")

    def compare(group: pa.Table) -> pa.Table:
        r = sorted(group.to_pylist(), key=lambda r: r["k"])

        def of(x):
            n = len(x["reps"]) // 8
            return np.frombuffer(x["reps"], "<i8"), np.frombuffer(x["weights"], "<i8"), np.frombuffer(x["data"]).reshape(n, x["dim"]), np.frombuffer(x["places"]).reshape(n, -1)

        a, b, same = of(r[0]), of(r[-1]), len(r) == 1
        reps = a[0] if same else np.concatenate([a[0], b[0]])
        weights = a[1] if same else np.concatenate([a[1], b[1]])
        shift, n_links, root = 0 if same else len(a[0]), np.zeros(len(reps), np.int64), np.arange(len(reps))

        def emit(i, j):
            j = j + shift
            np.add.at(n_links, i, weights[j])
            np.add.at(n_links, j, weights[i])
            while (open_ := root[i] != root[j]).any():
                i, j = i[open_], j[open_]
                x, y = root[i], root[j]
                np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
                while (root != root[root]).any():
                    root[:] = root[root]

        interval_join((a[2], a[3]), (b[2], b[3]), same, cosine, emit)
        got = n_links > 0
        return pa.table({"rep": reps[got], "n": n_links[got], "root": reps[root[got]]})

    linked = stored(sides.groupBy("i", "j").applyInArrow(compare, "rep long, n long, root long"), "vector-links")
    counts = linked.groupBy("rep").agg(F.sum("n").alias("n"))
    labels = components(linked.select(F.col("rep").alias("a"), F.col("root").alias("b")))
    final = classes.join(counts, "rep", "left").join(labels, F.col("rep") == F.col("node"), "left").select("label", "vector", (F.coalesce("n", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    out = flagged.where("good").join(final, ["label", "vector"]).select("vec_id", "n_links", "component_id").unionByName(flagged.where("not good").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id")))
    return out.select("vec_id", "n_links", "component_id", F.col("vec_id").eqNullSafe(F.col("component_id")).alias("kept"))


def op4_epsilon_grid_order_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))
