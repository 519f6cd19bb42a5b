"""Eigenvectors, singular vectors, partitions, labels and dense subgraphs by products only."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..compress.engine import decompress
from ..iterate import NotConverged
from ..linalg.layout import prepare
from ..linalg.spmv import as_operator, multiply
from ..model import Graph, LinkGraph, RelayGraph, degrees, node_ids
from ..storage import discard, materialize, partitions, tidy


@dataclass
class Spectrum:
    """values and (id, x) vectors, largest first; left vectors for singular triples; residual norms."""

    values: list[float]
    vectors: list[DataFrame]
    residuals: list[float]
    left: list[DataFrame] | None = None
    converged: bool = False
    iterations: int = 0
    trace: list[float] = field(default_factory=list)

    def settled(self) -> Spectrum:
        if not self.converged:
            raise NotConverged(f"residuals {self.residuals} after {self.iterations} steps")
        return self


#: Vectors of a space, unless three blocks need more.
ROOM = 28


def _matrix(column: pa.Array) -> np.ndarray:
    """A column of numbers, or of arrays of equal length, as a matrix."""
    if not pa.types.is_list(column.type):
        return column.to_numpy(zero_copy_only=False)[:, None]
    return column.flatten().to_numpy().reshape(len(column), -1) if len(column) else np.zeros((0, 0))


def inner_products(df: DataFrame, cols: list[str], n: int | None = None) -> np.ndarray:
    """Inner products of what the columns ``cols`` hold (numbers, or arrays; ``n`` in all) and, last, of a column of ones:
    tasks send sums of their rows' products."""
    n = (n or len(cols)) + 1

    def partial(batches):
        total = np.zeros((n, n))
        for batch in batches:
            if len(batch):
                x = np.column_stack([*map(_matrix, batch.columns), np.ones(len(batch))])
                total += x.T @ x
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(n * n)), pa.array(total.ravel())], names=["i", "x"])

    out = np.zeros(n * n)
    for r in df.select(*cols).mapInArrow(partial, "i long, x double").groupBy("i").agg(F.sum("x").alias("x")).collect():
        out[r.i] = r.x
    return out.reshape(n, n)


def combinations(weights: np.ndarray, shift: np.ndarray | None = None):
    """A function of two columns of arrays: the row vector of all their numbers, times ``weights``, less ``shift``.

    Rows stay where they are, and the plan does not grow with the number of vectors.
    """

    @F.arrow_udf("array<double>")
    def combine(v: pa.Array, a: pa.Array) -> pa.Array:
        x = np.column_stack([_matrix(v), _matrix(a)]) @ weights if len(v) else np.zeros((0, weights.shape[1]))
        x = x - shift if shift is not None else x
        return pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1) * weights.shape[1], pa.int32()), pa.array(np.ascontiguousarray(x).ravel()))

    return combine


@tidy
def _subspace(apply, ids: DataFrame, m: int, tol: float, max_iter: int, buckets: int, extra: int = 6, centered: bool = False) -> Spectrum:
    """Top ``m`` eigenpairs of the symmetric operator ``apply`` in a growing space with Rayleigh-Ritz values.

    A step adds the residuals of the best vectors to the space, so values that lie close together are parted by few
    products; a space without room for more begins anew with its best vectors. A step writes the space's vectors (v) and
    their images (a), and the driver gets their inner products, at most a few thousand numbers. ``centered`` keeps to
    vectors that sum to zero.
    """
    n = ids.count()
    if not n:
        return Spectrum([], [], [], converged=True)
    b = min(m + extra, n)
    m = min(m, b)
    room, most = max(3 * b, min(4 * b, ROOM)), b
    mark = lambda i: F.lit(1.0) + F.pmod(F.xxhash64("id", F.lit(i)), F.lit(1009)) / 1009.0
    spark, bucket = ids.sparkSession, ("id", buckets)

    with partitions(spark, buckets):
        space = materialize(ids.select("id", F.array(*[mark(i) for i in range(b)]).alias("v"), F.expr("cast(array() as array<double>)").alias("a")).repartition(buckets, "id"), "block", bucket=bucket)
        all_of = inner_products(space, ["v"], b)
        mean = all_of[:b, b] / n if centered else np.zeros(b)
        g = all_of[:b, :b] - n * np.outer(mean, mean)
        size, u = np.linalg.eigh(g)
        good = size > 1e-13 * max(size.max(), 1e-300)
        w = u[:, good] / np.sqrt(size[good])
        #: New vectors as combinations of (columns v, columns a) and a shift; the space's own ones that stay, likewise.
        fresh, shift, stay = w, mean @ w, np.zeros((b, 0))
        out = Spectrum([], [], [])
        for step in range(1, max_iter + 1):
            p, r = stay.shape[1], fresh.shape[1]
            k, none, whole = p + r, np.zeros_like(stay), stay.shape[0] == p and np.array_equal(stay, np.eye(p))
            own = np.zeros((len(fresh), 0)) if whole or not p else np.block([[stay, none], [none, stay]])
            made = space.select("*", combinations(np.hstack([own, fresh]), np.concatenate([np.zeros(own.shape[1]), shift]))("v", "a").alias("w"))
            at = own.shape[1]
            image = apply(made.selectExpr("id", *[f"w[{at + i}] as x{i}" for i in range(r)])).selectExpr("id as __i", *[f"x{i} as y{i}" for i in range(r)])
            old_v, old_a = ("v", "a") if whole and p else (f"slice(w, 1, {p})", f"slice(w, {p + 1}, {p})")
            ys = ", ".join(f"coalesce(y{i}, 0D)" for i in range(r))
            both = made.join(image, F.expr("id = __i"), "left").selectExpr("id", f"concat({old_v}, slice(w, {at + 1}, {r})) as v", f"concat({old_a}, array({ys})) as a")
            old, space = space, materialize(both, "block", bucket=bucket)
            discard(old)
            all_of = inner_products(space, ["v", "a"], 2 * k)
            G, H, Q, sums = all_of[:k, :k], all_of[:k, k : 2 * k], all_of[k : 2 * k, k : 2 * k], all_of[: 2 * k, 2 * k]
            H = (H + H.T) / 2
            size, u = np.linalg.eigh(G)
            good = size > 1e-13 * max(size.max(), 1e-300)
            w = u[:, good] / np.sqrt(size[good])
            value, vector = np.linalg.eigh(w.T @ H @ w)
            value, best = value[::-1], (w @ vector)[:, ::-1]
            m, b = min(m, len(value)), min(most, len(value))
            c, t = best[:, :b], value[:b]
            cross = (c.T @ H @ c) * t
            left = c.T @ Q @ c - cross - cross.T + (c.T @ G @ c) * np.outer(t, t)
            miss = [float(max(left[i, i], 0.0)) ** 0.5 for i in range(m)]
            out.values, out.residuals, out.iterations = [float(x) for x in value[:m]], miss, step
            out.trace.append(max(miss))
            out.converged = all(e <= tol * max(abs(x), 1.0) for e, x in zip(miss, value, strict=False))
            if out.converged or step == max_iter:
                kept = materialize(space.select("id", combinations(np.vstack([best[:, :m], np.zeros((k, m))]))("v", "a").alias("v")), "vectors")
                out.vectors = [kept.selectExpr("id", f"v[{j}] as x") for j in range(m)]
                return out
            stay = np.eye(k) if k + b <= room else best[:, : min(room - b, 2 * b, best.shape[1])]
            made = np.vstack([-c * t, c])
            shift = sums @ made / n if centered else np.zeros(b)
            size, u = np.linalg.eigh(left - n * np.outer(shift, shift))
            good = size > max(1e-15 * float(np.abs(t).max()) ** 2, 1e-10 * size.max())
            good[-1] = True
            w = u[:, good] / np.sqrt(np.maximum(size[good], 1e-300))
            fresh, shift = made @ w, shift @ w
    return out


def _full(ids: DataFrame, y: DataFrame) -> DataFrame:
    cols = [c for c in y.columns if c != "id"]
    return ids.join(y, "id", "left").selectExpr("id", *[f"coalesce({c}, 0D) as {c}" for c in cols])


def is_symmetric(g: Graph) -> bool:
    """Whether each link has its opposite; a compressed graph is asked by products with two hashed vectors."""
    if isinstance(g, LinkGraph):
        return g.is_symmetric()
    x = node_ids(g).select("id", *[F.pmod(F.xxhash64("id", F.lit(i)), F.lit(1 << 30)).alias(f"x{i}") for i in range(2)])
    one, two = multiply(g, x), multiply(g, x, "in").withColumnsRenamed({"x0": "z0", "x1": "z1"})
    return one.join(two, "id", "full").filter("not (x0 <=> z0 and x1 <=> z1)").limit(1).count() == 0


def eigenvectors(g: Graph, m: int = 1, tol: float = 1e-6, max_iter: int = 100) -> Spectrum:
    """Top eigenvectors of a symmetric graph."""
    if not is_symmetric(g):
        raise ValueError("orthogonal eigenvectors need a symmetric graph; use singular_vectors")
    op, lay = as_operator(g), prepare(g, "out")
    return _subspace(op.t, op.ids, m, tol, max_iter, lay.buckets)


def laplacian_vectors(g: Graph, m: int = 1, tol: float = 1e-6, max_iter: int = 200) -> Spectrum:
    """Smallest eigenvectors of D - E but the constant one, by those of c I - (D - E)."""
    if not is_symmetric(g):
        raise ValueError("the Laplacian needs a symmetric graph")
    op, lay = as_operator(g), prepare(g, "out")
    with partitions(g.edges.sparkSession, lay.buckets):
        d = materialize(degrees(g).select("id", "outdeg").repartition(lay.buckets, "id"), "degrees", bucket=("id", lay.buckets))
    c = 2.0 * float(d.agg(F.max("outdeg")).first()[0] or 1)

    def apply(x: DataFrame) -> DataFrame:
        cols = [k for k in x.columns if k != "id"]
        y = op.t(x).withColumnsRenamed({k: f"e{k}" for k in cols})
        return x.join(d, "id").join(y, "id", "left").selectExpr("id", *[f"({c!r}D - outdeg) * {k} + coalesce(e{k}, 0D) as {k}" for k in cols])

    s = _subspace(apply, op.ids, m, tol, max_iter, lay.buckets, centered=True)
    s.values = [c - v for v in s.values]
    return s


def spectral_partition(g: Graph, cut: str = "median", tol: float = 1e-4, max_iter: int = 100, k: int = 2) -> DataFrame:
    """(id, side) by the second Laplacian vector: above the median (for k > 2, k parts of about equal size), by sign,
    or the prefix of least conductance (sweep)."""
    if cut not in ("median", "sign", "sweep") or (k != 2 and cut != "median") or k < 2:
        raise ValueError("cuts are median, sign and sweep; more than two parts are cut by size only")
    v = laplacian_vectors(g, 1, tol, max_iter).vectors[0]
    if cut == "sweep":
        from ..walk.walks import prefixes

        swept = materialize(prefixes(g, v.selectExpr("id", "x as key")), "swept")
        best = swept.filter("conductance is not null").orderBy("conductance", "place").first()
        at = best.place if best else 0
        return v.select("id").join(swept, "id", "left").select("id", F.coalesce((F.col("place") > at).cast("int"), F.lit(1)).alias("side"))
    at = v.agg(F.percentile_approx("x", [i / k for i in range(1, k)], 10_000)).first()[0] if cut == "median" else [0.0]
    side = sum((F.when(F.col("x") > F.lit(float(a)), 1).otherwise(0) for a in at or []), F.lit(0))
    return v.select("id", side.cast("int").alias("side"))


def singular_vectors(g: Graph, m: int = 1, tol: float = 1e-6, max_iter: int = 100) -> Spectrum:
    """Top right singular vectors of E by products with E and E^T in turn; left ones follow by one product."""
    op, lay = as_operator(g), prepare(g, "out", "in")
    s = _subspace(lambda x: op.t(op.n(x)), op.ids, m, tol, max_iter, lay.buckets)
    s.values = [max(v, 0.0) ** 0.5 for v in s.values]
    s.left = [materialize(_full(op.ids, op.n(v)).selectExpr("id", f"x / {max(value, 1e-300)!r}D as x"), "left") for v, value in zip(s.vectors, s.values, strict=True)]
    return s


def propagate_labels(g: Graph, seeds: DataFrame, mu: float = 0.5, steps: int = 10) -> DataFrame:
    """(id, label, score): ``seeds`` (id, label) spread over links in both directions, scaled by degree.

    One block product carries all labels, one column each.
    """
    op, d = as_operator(g), degrees(g).select("id", (F.col("outdeg") + F.col("indeg")).alias("deg"))
    labels = [r[0] for r in seeds.select("label").distinct().orderBy("label").limit(1001).collect()]
    if len(labels) > 1000:
        raise ValueError("more than 1,000 labels; split the seeds")
    cols = [f"y{i}" for i in range(len(labels))]
    base = op.ids.join(d, "id").join(seeds.dropDuplicates(["id"]).select("id", "label"), "id", "left")
    base = materialize(base.select("id", "deg", *[F.when(F.col("label") == x, 1.0).otherwise(0.0).alias(c) for x, c in zip(labels, cols, strict=True)]), "seeds")
    s = base
    for _ in range(steps):
        x = s.filter("deg > 0").select("id", *[(F.col(c) / F.sqrt("deg")).alias(c) for c in cols])
        got = op.t(x).unionByName(op.n(x)).groupBy("id").agg(*[F.sum(c).alias(f"n_{c}") for c in cols])
        own = base.select("id", "deg", *[F.col(c).alias(f"b_{c}") for c in cols])
        s = own.join(got, "id", "left").select("id", "deg", *[((1 - mu) * F.col(f"b_{c}") + mu * F.coalesce(F.col(f"n_{c}") / F.sqrt("deg"), F.lit(0.0))).alias(c) for c in cols])
        s = materialize(s, "labels")
    best = F.greatest(*[F.struct(F.col(c).alias("score"), F.lit(-i).alias("i")) for i, c in enumerate(cols)]) if len(cols) > 1 else F.struct(F.col(cols[0]).alias("score"), F.lit(0).alias("i"))
    names = F.array(*[F.lit(x) for x in labels])
    return s.withColumn("b", best).filter("b.score > 0").select("id", F.element_at(names, 1 - F.col("b.i")).alias("label"), F.col("b.score").alias("score"))


def dense_subgraph(g: Graph, tol: float = 1e-4, max_iter: int = 50, grid: float = 1.3) -> tuple[float, int, int]:
    """(density, sources, targets): best pair of prefixes by singular vectors, |E(S, T)| / sqrt(|S| |T|).

    Nodes are ranked by the vectors; prefix sizes follow a geometric grid, so all pairs of cells are counted in one
    aggregation of the edges by (source cell, target cell). On a compressed graph the vectors come from products on it;
    only the counts read the edges that it stands for.
    """
    e = decompress(g) if isinstance(g, RelayGraph) else g.edges
    s = singular_vectors(g, 1, tol, max_iter)
    n = max(node_ids(g).count(), 1)
    sizes, k = [1], 1
    while k < n:
        k = min(n, max(k + 1, int(k * grid)))
        sizes.append(k)
    ends = e.agg(F.count_distinct("src"), F.count_distinct("dst")).first()
    sizes = sorted({*sizes, *(max(x, 1) for x in ends)})  # so that all sources with all targets are a pair, too

    def cell(v: DataFrame, name: str) -> DataFrame:
        from ..ids import dense_index

        placed = dense_index(v.select("id", (-F.abs("x")).alias("key")), ["key", "id"], "place", 1)
        return placed.select(F.col("id").alias(name), F.aggregate(F.array(*[F.lit(x) for x in sizes]), F.lit(0), lambda a, x: a + (x < F.col("place")).cast("int")).alias(f"{name}_cell"))

    grid_counts = e.join(cell(s.left[0], "src"), "src").join(cell(s.vectors[0], "dst"), "dst").groupBy("src_cell", "dst_cell").agg(F.count("*").alias("n")).collect()
    m = np.zeros((len(sizes), len(sizes)))
    for r in grid_counts:
        m[r.src_cell, r.dst_cell] += r.n
    density = m.cumsum(0).cumsum(1) / np.sqrt(np.outer(sizes, sizes))
    i, j = np.unravel_index(int(density.argmax()), density.shape)
    return float(density[i, j]), sizes[i], sizes[j]
