"""Embedding near-duplicates by product quantisation with provably sufficient probes.

Unit vectors are dealt to coarse inverted lists; what a list's centre leaves over
is coded by subspaces. A cosine of ``c`` is a distance of r = sqrt(2 - 2c) between
unit vectors, so by the triangle inequality a query needs only the lists whose
centre lies within r of their radius, only the members whose centre distance is
within r of its own, and only those whose table-lookup distance, less the
member's known coding error, is at most r. Nothing at or above the threshold can
be lost; what is left is judged by its exact cosine in double precision.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import checkpointed, shuffle_parts
from tilegraph.llm.components import components, link_forest

FIT_ROWS, FIT_BYTES = 8192, 16 << 20
SLACK = 1e-6
#: Lists of all labels whose sizes travel with the task rather than with the rows.
MOST_KNOWN = 100_000


def _nearest(x: np.ndarray, centres: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    d2 = (x * x).sum(1)[:, None] - 2 * x @ centres.T + (centres * centres).sum(1)[None, :]
    at = d2.argmin(1)
    return at, np.sqrt(np.maximum(d2[np.arange(len(x)), at], 0))


def k_means(x: np.ndarray, k: int, rounds: int = 8, seed: int = 0) -> np.ndarray:
    rng = np.random.default_rng(seed)
    centres = x[rng.choice(len(x), min(k, len(x)), replace=False)].copy()
    for _ in range(rounds):
        at, _ = _nearest(x, centres)
        n = np.bincount(at, minlength=len(centres))
        for j in range(x.shape[1]):
            total = np.bincount(at, weights=x[:, j], minlength=len(centres))
            centres[n > 0, j] = total[n > 0] / n[n > 0]
    return centres


class Quantiser:
    """Coarse centres and per-subspace codebooks over zero-padded unit vectors."""

    def __init__(self, sample: np.ndarray, n_lists: int, subspaces: int = 8, codewords: int = 64):
        self.centres = k_means(sample, n_lists)
        self.parts = np.array_split(np.arange(sample.shape[1]), min(subspaces, sample.shape[1]))
        left = sample - self.centres[_nearest(sample, self.centres)[0]]
        self.books = [k_means(np.ascontiguousarray(left[:, p]), codewords, seed=1 + i) for i, p in enumerate(self.parts)]

    def encode(self, x: np.ndarray):
        """(list, distance to its centre, codes, coding error) of each row."""
        at, far = _nearest(x, self.centres)
        left = x - self.centres[at]
        codes = np.stack([_nearest(left[:, p], b)[0] for p, b in zip(self.parts, self.books, strict=True)], axis=1).astype(np.uint8)
        return at, far, codes, np.linalg.norm(left - self.decode(codes), axis=1)

    def decode(self, codes: np.ndarray) -> np.ndarray:
        out = np.zeros((len(codes), self.centres.shape[1]))
        for i, (p, b) in enumerate(zip(self.parts, self.books, strict=True)):
            out[:, p] = b[codes[:, i]]
        return out

    def lookup(self, q: np.ndarray, at: int, codes: np.ndarray) -> np.ndarray:
        """Asymmetric distances of queries to coded members of list ``at``."""
        left, total = q - self.centres[at], np.zeros((len(q), len(codes)))
        for i, (p, b) in enumerate(zip(self.parts, self.books, strict=True)):
            sub = left[:, p]
            table = (sub * sub).sum(1)[:, None] - 2 * sub @ b.T + (b * b).sum(1)[None, :]
            total += table[:, codes[:, i]]
        return np.sqrt(np.maximum(total, 0))


def _matrix(column: pa.Array, width: int) -> np.ndarray:
    """Rows of a list column as doubles, padded with zeros to ``width``, scaled to length 1."""
    sizes = np.diff(column.offsets.to_numpy())
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    out = np.zeros((len(sizes), width))
    out[np.repeat(np.arange(len(sizes)), sizes), np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)] = flat
    out /= np.abs(out).max(axis=1, keepdims=True)
    return out / np.sqrt((out * out).sum(axis=1))[:, None]


def _index(q: Quantiser, width: int, radius: float):
    """Code each class; rows of (label, dim, list) with its distance to the centre."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            at, far, codes, error = q.encode(_matrix(b.column(4), width))
            yield pa.RecordBatch.from_arrays(
                [
                    *b.columns[:4], pa.array(at.astype(np.int32)), pa.array(far), pa.array(error),
                    pa.array([c.tobytes() for c in codes], pa.binary()), b.column(4),
                ],
                names=["label", "dim", "rep", "n", "list", "far", "error", "codes", "vec"],
            )

    return run


def _visits(mine, other):
    """Which of two lists, or blocks of a list, asks the other: one way for each pair, and about half of the others for each."""
    return (mine < other) == ((mine + other) % 2 == 0)


def _route(q: Quantiser, width: int, radius: float, known: dict[tuple[str, int], str] | None):
    """Each class goes to its own block and to the blocks it has to probe.

    ``known`` has the blocks of the lists by (label, dim), where they are few;
    elsewhere each row brings those of its label.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            x = _matrix(b.column(8), width)
            to_centre = np.sqrt(np.maximum(1 - 2 * x @ q.centres.T + (q.centres * q.centres).sum(1)[None, :] + ((x * x).sum(1) - 1)[:, None], 0))
            lists, reps = b.column(4).to_numpy(), b.column(2).to_numpy()
            plans = b.column(9).to_pylist() if known is None else [known[k] for k in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)]
            pick, out = [], {k: [] for k in ("list", "block", "asks", "far")}
            parsed: dict[str, tuple] = {}
            for i in range(b.num_rows):
                plan = parsed.get(plans[i])
                if plan is None:
                    rows = [r.split(":") for r in plans[i].split(",")]
                    plan = parsed[plans[i]] = tuple(np.array([t(r[k]) for r in rows]) for k, t in ((0, int), (1, int), (2, float)))
                of, n_blocks, reach = plan
                mine = lists[i]
                own_block = int(reps[i]) % int(n_blocks[of == mine][0])
                need = ((of == mine) | _visits(mine, of)) & (to_centre[i, of] - reach <= radius + SLACK)
                out["list"].append(mine), out["block"].append(own_block), out["asks"].append(0), out["far"].append(to_centre[i, mine])
                pick.append(i)
                for l, n in zip(of[need], n_blocks[need], strict=True):
                    for k in range(n):
                        if l == mine and (k == own_block or not _visits(own_block, k)):
                            continue
                        out["list"].append(l), out["block"].append(k), out["asks"].append(1), out["far"].append(to_centre[i, l])
                        pick.append(i)
            take = b.take(pa.array(pick, pa.int64()))
            yield pa.RecordBatch.from_arrays(
                [
                    take.column(0), take.column(1), pa.array(out["list"], pa.int32()), pa.array(out["block"], pa.int32()), pa.array(out["asks"], pa.int32()),
                    take.column(2), take.column(3), pa.array(out["far"], pa.float64()), take.column(6), take.column(7), take.column(8),
                ],
                names=["label", "dim", "list", "block", "asks", "rep", "n", "far", "error", "codes", "vec"],
            )

    return run


def _search(q: Quantiser, width: int, threshold: float, radius: float):
    """Rows come sorted by (label, dim, list, block, asks). Emits link counts and stars."""

    def pairs(asking, held):
        x, far = asking["x"], asking["far"]
        near = np.abs(far[:, None] - held["far"][None, :]) <= radius + SLACK
        near &= q.lookup(x, held["list"], held["codes"]) - held["error"][None, :] <= radius + SLACK
        i, j = np.nonzero(near)
        if len(i) * 4 > near.size:
            cosine = (x @ held["x"].T)[i, j]
        else:
            cosine = np.concatenate([np.einsum("ij,ij->i", x[i[s : s + 65536]], held["x"][j[s : s + 65536]]) for s in range(0, len(i), 65536)] or [np.zeros(0)])
        ok = cosine >= threshold
        return i[ok], j[ok]

    def emit(ids, counts, a, b):
        some = counts > 0
        n = int(some.sum())
        return pa.RecordBatch.from_arrays(
            [
                pa.array(np.concatenate([ids[some], a])), pa.array(np.concatenate([counts[some], np.zeros(len(a), np.int64)])),
                pa.array(np.concatenate([np.full(n, -1), b]).astype(np.int64), mask=np.r_[np.ones(n, bool), np.zeros(len(b), bool)]),
            ],
            names=["id", "links", "root"],
        )

    def load(rows):
        b = pa.Table.from_batches(rows).combine_chunks().to_batches()[0]
        return {
            "rep": b.column(5).to_numpy(), "n": b.column(6).to_numpy(), "far": b.column(7).to_numpy(), "error": b.column(8).to_numpy(),
            "codes": np.frombuffer(b"".join(b.column(9).to_pylist()), np.uint8).reshape(b.num_rows, -1), "x": _matrix(b.column(10), width), "list": b.column(2)[0].as_py(),
        }

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, waiting, held, counts = None, [], None, None

        def ask(asking, same=False):
            for s in range(0, len(asking["rep"]), 256):
                part = {k: v[s : s + 256] for k, v in asking.items() if k in ("rep", "n", "far", "x")}
                i, j = pairs(part, held)
                if same:
                    i, j = i[i + s != j], j[i + s != j]
                else:
                    np.add.at(counts, j, part["n"][i])
                if len(i):
                    links = np.bincount(i, weights=held["n"][j], minlength=len(part["rep"])).astype(np.int64)
                    yield emit(part["rep"], links, *link_forest(part["rep"][i], held["rep"][j]))

        def open_block():
            nonlocal held, counts
            held = load(waiting)
            counts = np.zeros(len(held["rep"]), np.int64)
            yield from ask(held, same=True)

        def close_block():
            if waiting and held is None:
                yield from open_block()
            if held is not None and counts.any():
                none = np.zeros(0, np.int64)
                yield emit(held["rep"], counts, none, none)

        for b in batches:
            keys = list(zip(*(b.column(c).to_pylist() for c in range(5)), strict=True))
            lo = 0
            while lo < len(keys):
                hi = lo + 1
                while hi < len(keys) and keys[hi] == keys[lo]:
                    hi += 1
                if keys[lo][:4] != key:
                    yield from close_block()
                    key, waiting, held, counts = keys[lo][:4], [], None, None
                rows = b.slice(lo, hi - lo)
                if not keys[lo][4]:
                    waiting.append(rows)
                else:
                    if held is None:
                        yield from open_block()
                    yield from ask(load([rows]))
                lo = hi
        yield from close_block()

    return run


def near_vectors(
    rows: DataFrame, threshold: float = 0.93, list_size: int = 1024, most_lists: int = 1024, block_size: int = 2048, fit_rows: int = FIT_ROWS
) -> DataFrame:
    """(vec_id, n_links, component_id, kept), one row per row of ``rows(vec_id, embedding, label)``.

    Vectors link when their labels are equal and not null, their lengths are equal
    and their cosine is at least ``threshold``. A vector that is null, empty, zero
    or has a null or non-finite component, or has no vec_id or label, links with nothing and is its own
    component. Equal vectors of a label are one class: they count as links of each
    other without being paired. The quantiser is fitted on at most ``fit_rows``
    classes (and 16 MB of them), those with the smallest hash; every vector is
    indexed. Repeated rows count each, also where a vec_id is used by several
    vectors; further columns are ignored.
    """
    kind = "array<double>" if dict(rows.dtypes)["embedding"] == "array<double>" else "array<float>"
    base = rows.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast(kind).alias("vec"), F.col("label").cast("string").alias("label"))
    finite = F.forall("vec", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    fit = F.coalesce(finite & F.exists("vec", lambda v: v != 0) & F.col("vec_id").isNotNull() & F.col("label").isNotNull(), F.lit(False))
    sound = base.where(fit)
    classes = sound.groupBy("label", "vec").agg(F.min("vec_id").alias("low"), F.count("*").alias("n"))
    classes = checkpointed(classes.withColumns({"dim": F.size("vec"), "rep": F.monotonically_increasing_id()}))  # stored, so the numbers never change
    repeated = classes.groupBy("low").count().where("count > 1").limit(1).count()
    if not repeated:
        classes = classes.withColumn("rep", F.col("low"))
    total, width, labels = classes.agg(F.count("*"), F.max("dim"), F.count_distinct("label", "dim")).first()
    empty = rows.sparkSession.createDataFrame([], "id long, links long, component_id long")
    found = empty
    if total:
        radius = float(np.sqrt(max(0.0, 2 - 2 * threshold)))
        bound = max(256, min(fit_rows, FIT_BYTES // (4 * width)))
        sample = classes.orderBy(F.xxhash64("low"), "label").limit(bound).select("vec").toArrow().column(0).combine_chunks()
        n_lists = int(max(1, min(most_lists, total // (list_size * labels), len(sample) // 8)))
        q = Quantiser(_matrix(sample, width), n_lists)
        coded = classes.select("label", "dim", "rep", "n", "vec").mapInArrow(
            _index(q, width, radius), "label string, dim int, rep long, n long, list int, far double, error double, codes binary, vec " + kind
        )
        shape = coded.groupBy("label", "dim", "list").agg(F.count("*").alias("m"), F.max("far").alias("reach"))
        entry = F.concat_ws(":", "list", F.ceil(F.col("m") / block_size).cast("string"), F.col("reach").cast("string"))
        plan = shape.groupBy(F.col("label").alias("l2"), F.col("dim").alias("d2")).agg(F.array_join(F.sort_array(F.collect_list(entry)), ",").alias("plan"))
        known, planned = None, coded
        if labels * n_lists <= MOST_KNOWN:
            known = {(r["l2"], r["d2"]): r["plan"] for r in plan.collect()}
        else:
            planned = coded.join(plan, (coded.label == plan.l2) & (coded.dim == plan.d2)).drop("l2", "d2")
        ddl = "label string, dim int, list int, block int, asks int, rep long, n long, far double, error double, codes binary, vec " + kind
        routed = planned.mapInArrow(_route(q, width, radius, known), ddl)
        dealt = routed.repartition(shuffle_parts(rows), "label", "dim", "list", "block").sortWithinPartitions("label", "dim", "list", "block", "asks")
        out = checkpointed(dealt.mapInArrow(_search(q, width, threshold, radius), "id long, links long, root long"))
        links = out.where("root is null").groupBy("id").agg(F.sum("links").alias("links"))
        joined = components(out.where("root is not null").select(F.col("id").alias("a"), F.col("root").alias("b")))
        joined = joined.withColumnRenamed("id", "of")
        if repeated:  # a vec_id names several classes, so they were numbered
            members = joined.withColumnRenamed("component_id", "root").join(classes.select("rep", "low"), F.col("of") == F.col("rep"))
            joined = members.join(members.groupBy("root").agg(F.min("low").alias("component_id")), "root").select("of", "component_id")
        found = links.join(joined, F.col("id") == F.col("of"), "left").select("id", "links", "component_id")
    named = classes.select("label", "vec", "rep", "low", "n").join(found, F.col("rep") == F.col("id"), "left").select(
        F.col("label").alias("of_label"), F.col("vec").alias("of_vec"), (F.col("n") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"),
        F.coalesce("component_id", "low").alias("component_id"),
    )
    linked = sound.join(named, (F.col("label") == F.col("of_label")) & (F.col("vec") == F.col("of_vec"))).select("vec_id", "n_links", "component_id")
    alone = base.where(~fit).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.union(alone).select("vec_id", "n_links", "component_id", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def op1_embedding_near_dedup(spark, sf_dir: str) -> DataFrame:
    return near_vectors(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


OP1_SQL = """
with recursive v as (select vec_id, label, list_transform(embedding, lambda x: x::double) as e from embeddings
  where label is not null and embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0 and len(list_filter(embedding, lambda x: x <> 0)) > 0),
links as (select a.vec_id as a, b.vec_id as b from v a join v b on a.label = b.label and len(a.e) = len(b.e) and a.vec_id <> b.vec_id
  where list_cosine_similarity(a.e, b.e) >= 0.93),
reach(id, node) as (select vec_id, vec_id from v union select r.id, l.b from reach r join links l on r.node = l.a),
low as (select id, min(node) as component_id from reach group by id),
n as (select a as id, count(*) as n_links from links group by a)
select e.vec_id, coalesce(n.n_links, 0) as n_links, coalesce(low.component_id, e.vec_id) as component_id,
  e.vec_id = coalesce(low.component_id, e.vec_id) as kept
from embeddings e left join low on low.id = e.vec_id left join n on n.id = e.vec_id
"""
