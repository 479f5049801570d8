"""Exact deduplication by distributed most-significant-digit radix partitioning.

The first digit is the byte length, the next digits are runs of successive text
bytes. A group whose different texts are more than a task should hold is split by
a run eight times as long, again and again until none is left or its texts have
ended, before the texts travel; inside a task the recursion goes on byte run by
byte run until a group is a single text or its texts have ended. Equality comes
from the bytes themselves; the SHA-256 is output only.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import checkpointed, shuffle_parts, text_bytes

FIRST_RUN, LONGER = 16, 8
#: Bytes of different texts a group may have, whatever the size of the corpus.
GROUP_BYTES = 64 << 20
#: Heavy groups, of which there are at most one for GROUP_BYTES of input, are broadcast up to this number.
MOST_BROADCAST_GROUPS = 1_000_000

_OUT = pa.schema(
    [
        ("id", pa.int64()), ("sha", pa.string()), ("rep", pa.int64()), ("top_id", pa.int64()), ("n", pa.int64()),
        ("body", pa.binary()), ("n_bytes", pa.int64()), ("lead", pa.binary()),
    ]
)
_DDL = "id long, sha string, rep long, top_id long, n long, body binary, n_bytes long, lead binary"


def radix_groups(bodies: list[bytes]) -> list[list[int]]:
    """Positions of equal byte strings, by splitting on successive byte runs."""
    done, open_groups = [], [(list(range(len(bodies))), 0, 8)] if bodies else []
    while open_groups:
        members, at, run = open_groups.pop()
        if len(members) == 1:
            done.append(members)
            continue
        parts = defaultdict(list)
        for i in members:
            parts[bodies[i][at : at + run]].append(i)
        for digits, inside in parts.items():
            if len(digits) < run:  # ended: nothing follows
                done.append(inside)
            else:
                open_groups.append((inside, at + run, run * 2))
    return done


def _top(ids: list) -> int | None:
    return max((i for i in ids if i is not None), default=None)


def _combine(buffer_bytes: int):
    """Map side: one representative of each text per buffer carries the text on."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        serial = TaskContext.get().partitionId() << 40
        ids, bodies, leads, held = [], [], [], 0

        def flush():
            nonlocal serial
            rows = []
            for members in radix_groups(bodies):
                first, n = members[0], len(members)
                body = bodies[first]
                sha, token, serial = hashlib.sha256(body).hexdigest(), serial, serial + 1
                rows.append((ids[first], sha, token, _top([ids[i] for i in members]), n, body, len(body), leads[first]))
                rows += [(ids[i], sha, token, None, 0, None, -1, b"%d" % (token + i)) for i in members[1:]]
            for lo in range(0, len(rows), 2000):
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, type=f.type) for c, f in zip(zip(*rows[lo : lo + 2000], strict=True), _OUT, strict=True)], schema=_OUT
                )

        for batch in batches:
            for i, body, lead in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                ids.append(i)
                bodies.append(body)
                leads.append(lead)
                held += len(body) + 64
                if held >= buffer_bytes:
                    yield from flush()
                    ids, bodies, leads, held = [], [], [], 0
        yield from flush()

    return run


def _merge(group_bytes: int):
    """Reduce side: rows come sorted by (n_bytes, lead); equal texts get one (keep_id, size).

    A group that grows beyond ``group_bytes`` is compacted: of equal texts one goes
    on for all, and the others name it as their chief.
    """
    schema = pa.schema(
        [("id", pa.int64()), ("sha", pa.string()), ("rep", pa.int64()), ("keep_id", pa.int64()), ("size", pa.int64()), ("is_rep", pa.bool_()), ("chief", pa.int64())]
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, key, held, bound, out = [], None, 0, group_bytes, []

        def compact():
            nonlocal group, held, bound
            kept = []
            for members in radix_groups([r[5] for r in group]):
                chief = group[members[0]]
                out.extend((*group[i][:3], None, 0, True, chief[2]) for i in members[1:])
                kept.append((*chief[:3], _top([group[i][3] for i in members]), sum(group[i][4] for i in members), chief[5]))
            group, held = kept, sum(len(r[5]) + 64 for r in kept)
            bound = max(group_bytes, 2 * held)

        def close():
            nonlocal group, held, bound
            for members in radix_groups([r[5] for r in group]):
                keep, size = _top([group[i][3] for i in members]), sum(group[i][4] for i in members)
                out.extend((*group[i][:3], keep, size, True, None) for i in members)
            group, held, bound = [], 0, group_bytes

        def drain():
            return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)

        for batch in batches:
            for row in zip(*(batch.column(k).to_pylist() for k in range(8)), strict=True):
                if row[5] is None:
                    out.append((row[0], row[1], row[2], None, 0, False, None))
                else:
                    if key != (row[6], row[7]):
                        close()
                        key = (row[6], row[7])
                    group.append(row[:6])
                    held += len(row[5]) + 64
                    if held > bound:
                        compact()
                if len(out) >= 4096:
                    yield drain()
                    out = []
        close()
        if out:
            yield drain()

    return run


def _with_lead(docs: DataFrame, group_bytes: int) -> DataFrame:
    """Add n_bytes and the leading byte run, longer where the different texts of a (length, run) are too many.

    Copies do not make a group heavy: texts are counted by a sketch, which decides
    about partitions only. Heavy groups stay a table; nothing of them is gathered
    on the driver but their number.
    """
    base = docs.select(F.col("doc_id").cast("long").alias("id"), text_bytes().alias("body"))
    base = base.withColumn("n_bytes", F.octet_length("body").cast("long"))
    out, run = base.withColumn("lead", F.substring("body", 1, FIRST_RUN)), FIRST_RUN
    while True:
        open_rows = out.where((F.col("n_bytes") > run) & (F.octet_length("lead") == run))
        many = open_rows.groupBy("n_bytes", "lead").count().where(F.col("count") * F.col("n_bytes") > group_bytes)
        many = checkpointed(many.select(F.col("n_bytes").alias("of_bytes"), F.col("lead").alias("of_lead")))
        n = many.count()
        if not n:
            return out.select("id", "body", "lead")

        def met(table: DataFrame, count: int):
            near = F.broadcast(table) if count <= MOST_BROADCAST_GROUPS else table
            return near, (F.col("n_bytes") == F.col("of_bytes")) & (F.col("lead") == F.col("of_lead"))

        near, on = met(many, n)
        texts = F.approx_count_distinct(F.xxhash64("body"))
        heavy = open_rows.join(near, on).groupBy("of_bytes", "of_lead").agg(texts.alias("texts")).where(F.col("texts") * F.col("of_bytes") > group_bytes)
        heavy = checkpointed(heavy.select("of_bytes", "of_lead"))
        n = heavy.count()
        if not n:
            return out.select("id", "body", "lead")
        near, on = met(heavy, n)
        longer = F.when(F.col("of_bytes").isNotNull(), F.substring("body", 1, run * LONGER)).otherwise(F.col("lead"))
        out = out.join(near, on, "left").withColumn("lead", longer).drop("of_bytes", "of_lead")
        run *= LONGER


def _resolved(led_on: DataFrame, reps: DataFrame) -> DataFrame:
    """What the chiefs hold, for those that named them; a chief may itself have been led on later."""
    todo, done = led_on.select("id", "sha", "rep", "chief"), None
    further = led_on.select(F.col("rep").alias("was"), F.col("chief").alias("now"))
    ends = reps.select(F.col("rep").alias("chief"), "k", "s")
    while True:
        got = todo.join(ends, "chief").select("id", "sha", "rep", "k", "s")
        done = got if done is None else done.unionByName(got)
        todo = checkpointed(todo.join(further, F.col("chief") == F.col("was")).select("id", "sha", "rep", F.col("now").alias("chief")))
        if not todo.limit(1).count():
            return done


def exact_copies(docs: DataFrame, buffer_bytes: int = 32 << 20, group_bytes: int = GROUP_BYTES) -> DataFrame:
    """(doc_id, keep_id, group_size, kept, text_sha256), one row per row of ``docs``.

    ``docs`` needs doc_id and text; further columns are ignored. Null texts count
    as empty. Of equal texts the largest doc_id stays; a null doc_id never wins
    over another and is kept only if its whole group has none. If a kept row is
    repeated with the same doc_id and text, each repetition has kept = true (use
    ``drop_copies`` to keep one). Empty tables give an empty result.
    """
    led = _with_lead(docs, group_bytes)
    local = led.mapInArrow(_combine(buffer_bytes), _DDL)
    dealt = local.repartition(shuffle_parts(docs), "n_bytes", "lead").sortWithinPartitions("n_bytes", "lead")
    merged = checkpointed(dealt.mapInArrow(_merge(group_bytes), "id long, sha string, rep long, keep_id long, size long, is_rep boolean, chief long"))
    reps = merged.where("is_rep and chief is null").select("id", "sha", "rep", F.col("keep_id").alias("k"), F.col("size").alias("s"))
    led_on = merged.where("is_rep and chief is not null")
    if led_on.limit(1).count():
        reps = checkpointed(reps.unionByName(_resolved(led_on, reps)))
    known = reps.select("rep", "k", "s")
    rest = merged.where("not is_rep").select("id", "sha", "rep").join(known, "rep").select("id", "sha", "k", "s")
    whole = reps.select("id", "sha", "k", "s").union(rest)
    return whole.select(
        F.col("id").alias("doc_id"), F.col("k").alias("keep_id"), F.col("s").alias("group_size"),
        F.col("id").eqNullSafe(F.col("k")).alias("kept"), F.col("sha").alias("text_sha256"),
    )


def drop_copies(docs: DataFrame) -> DataFrame:
    """``docs`` with one row of each text, all its columns as they were.

    Rows are picked by doc_id and text together, so a doc_id used by several
    texts is safe; only where a kept row is itself repeated are the repetitions
    merged by a further shuffle.
    """
    kept = checkpointed(exact_copies(docs).where("kept").select(F.col("doc_id").alias("__keep"), F.col("text_sha256").alias("__sha")))
    repeated = kept.groupBy("__keep", "__sha").count().where("count > 1").limit(1).count()
    out = docs.join(
        kept.distinct() if repeated else kept,
        docs["doc_id"].eqNullSafe(kept["__keep"]) & (F.sha2(text_bytes(), 256) == kept["__sha"]), "left_semi",
    )
    return out.dropDuplicates(["doc_id", "text"]) if repeated else out


def op7_exact_dedup(spark, sf_dir: str) -> DataFrame:
    return exact_copies(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP7_SQL = """
with d as (select doc_id, coalesce(text, '') as body from documents),
g as (select body, max(doc_id) as keep_id, count(*) as group_size from d group by body)
select d.doc_id, g.keep_id, g.group_size, d.doc_id = g.keep_id as kept, sha256(d.body) as text_sha256
from d join g on d.body = g.body
"""
