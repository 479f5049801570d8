"""Layouts that a superstep joins in place: tiles by tile, the tile index by vertex, state by vertex.

Edges, tile bodies and indexes are written once as bucketed Parquet tables in the
checkpoint folder. Every step reads them where they lie: only rows of vertex
state, one a (tile, source) on the way in and one a (tile, target) on the way
back, cross the network.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tilegraph.engine.placement import stripe_of
from tilegraph.graph import Graph, checkpoint_folder, checkpointed, delete_path
from tilegraph.tiling.encode import PART_EDGES, with_part
from tilegraph.tiling.fill import Tiles, build_index

#: Runs of tiles a step can skip; each is one bit of what the driver sees of the active tiles.
CHUNKS = 4096
#: Ranges of tile ids pushed to a scan.
MOST_RANGES = 64
ROWS_PER_PART = 50_000
#: States up to this size are broadcast; the count is checked before the run.
MOST_BROADCAST_BYTES = 200 << 20

#: A fixed number of shuffle partitions, joins that reuse a partitioning by some of their keys, scans that keep the order of
#: their buckets, and no broadcast but those a path asks for.
_IN_PLACE = {
    "spark.sql.adaptive.enabled": "false", "spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.requireAllClusterKeysForCoPartition": "false", "spark.sql.legacy.bucketedTableScan.outputOrdering": "true",
}


@contextmanager
def in_place(spark: SparkSession, parts: int) -> Iterator[None]:
    """Session settings under which a step is planned; all of them are restored."""
    wanted = _IN_PLACE | {"spark.sql.shuffle.partitions": str(parts)}
    before = {k: spark.conf.get(k) for k in wanted}
    for k, v in wanted.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def parts_for(spark: SparkSession, rows: int) -> int:
    """The session's shuffle partitions, fewer for few rows; one alone would not count as hashed."""
    return max(2, min(int(spark.conf.get("spark.sql.shuffle.partitions")), 1 + rows // ROWS_PER_PART))


def laid_out(df: DataFrame, keys: list[str], parts: int, order: list[str] | None = None) -> DataFrame:
    """A checkpoint hashed by ``keys`` and sorted; later joins on the keys move nothing of it."""
    with in_place(df.sparkSession, parts):
        return checkpointed(df.repartition(parts, *keys).sortWithinPartitions(*(order or keys)))


@dataclass
class Stored:
    """A bucketed Parquet table."""

    df: DataFrame
    name: str
    path: str

    @classmethod
    def write(cls, df: DataFrame, keys: list[str], parts: int, order: list[str], row_group_bytes: int | None = None) -> Stored:
        """One sorted file a bucket, so the order of the files is that of the scan."""
        spark, name = df.sparkSession, f"tilegraph_{uuid.uuid4().hex}"
        path = f"{checkpoint_folder(spark)}/{name}"
        with in_place(spark, parts):
            writer = df.repartition(parts, *keys).write.format("parquet").bucketBy(parts, *keys).sortBy(*order).option("path", path)
            if row_group_bytes:
                writer = writer.option("parquet.block.size", row_group_bytes).option("parquet.page.row.count.limit", 1000)
            writer.saveAsTable(name)
        return cls(spark.table(name), name, path)

    def drop(self) -> None:
        spark = self.df.sparkSession
        spark.sql(f"drop table if exists {self.name}")
        delete_path(spark, self.path)


KEYS = ["tile_id", "part"]


@dataclass
class StoredTiles:
    """Tile edges or packed bodies by (tile, part), and the index (tile, part, local number, id) by id."""

    bodies: Stored
    index: Stored
    parts: int
    n_tiles: int
    packed: bool
    stripes: tuple[int, int] | None = None

    @classmethod
    def of(
        cls, tiles: Tiles, packed: DataFrame | None = None, parts: int | None = None, part_edges: int | None = PART_EDGES, row_group_bytes: int | None = None,
        stripes: tuple[int, int] | None = None,
    ) -> StoredTiles:
        """Store flat tiles, or ``packed`` rows of the same tiles.

        A tile of more than ``part_edges`` edges is cut into parts, each with its
        own rows of the index; None keeps tiles whole. ``pack`` must have been given
        the same. ``stripes`` (ids a stripe, owners) lays index and state by the owner
        of a vertex, interleaved ranges of ids, in place of a hash of its id.
        """
        spark = tiles.edges.sparkSession
        n_edges, last = tiles.edges.agg(F.count("*"), F.max("seq")).first()
        parts = parts or parts_for(spark, n_edges)
        edges = with_part(tiles.edges, part_edges)
        if packed is not None and (packed.agg(F.max("part")).first()[0] or 0) != ((last or 0) // part_edges if part_edges else 0):
            raise ValueError("the packed tiles are cut into other parts: give pack() the same part_edges")
        if packed is None:
            bodies = Stored.write(edges.select(*KEYS, "src", "dst", "w"), KEYS, parts, [*KEYS, "src"], row_group_bytes)
        else:
            needed = ["n_edges", "enc", "index", "src", "tgt", "cnt", "wt", "wkind"]
            bodies = Stored.write(packed.select(*KEYS, *needed), KEYS, parts, KEYS, row_group_bytes)
        index = build_index(edges)
        if stripes:
            index = index.withColumn("owner", stripe_of(F.col("id"), *stripes))
        by = ["owner"] if stripes else ["id"]
        return cls(bodies, Stored.write(index, by, parts, [*by, "id"] if stripes else by), parts, tiles.n_tiles, packed is not None, stripes)

    @property
    def chunk(self) -> int:
        return max(1, -(-self.n_tiles // CHUNKS))

    def drop(self) -> None:
        self.bodies.drop()
        self.index.drop()

    def only(self, chunks: list[int]) -> DataFrame:
        """Bodies of the runs of tiles named by ``chunks``, as ranges of tile ids that the scan skips by."""
        if not chunks:
            return self.bodies.df.where("false")
        if len(chunks) * self.chunk >= self.n_tiles:
            return self.bodies.df
        return self.bodies.df.where(_within(ranges(chunks, self.chunk)))


def ranges(chunks: list[int], width: int, most: int = MOST_RANGES) -> list[tuple[int, int]]:
    """At most ``most`` ranges of tile ids that cover the chunks; the smallest gaps are closed first."""
    at = sorted(chunks)
    gaps = sorted(range(1, len(at)), key=lambda i: at[i - 1] - at[i])[: most - 1]
    cuts = [0, *sorted(i for i in gaps if at[i] - at[i - 1] > 1), len(at)]
    return [(at[a] * width, at[b - 1] * width + width - 1) for a, b in zip(cuts, cuts[1:], strict=False)]


def _within(spans: list[tuple[int, int]]) -> Column:
    """A balanced disjunction, so its depth stays small."""
    if len(spans) == 1:
        return F.col("tile_id").between(*spans[0])
    half = len(spans) // 2
    return _within(spans[:half]) | _within(spans[half:])


@dataclass
class Layout:
    """What the steps of a run read: stored tiles, or edges by source, or edges as they are beside broadcast offers."""

    parts: int
    tiles: StoredTiles | None = None
    edges: DataFrame | None = None
    small: bool = False
    owned: list = field(default_factory=list)

    @classmethod
    def of(
        cls, graph: Graph, both_ways: bool = False, tiles: Tiles | StoredTiles | None = None, packed_tiles: DataFrame | None = None, engine: str = "flat", part_edges: int | None = PART_EDGES,
        parts: int | None = None, state_bytes: int = 16,
    ) -> Layout:
        """``owned`` is what this call stored, for ``drop``."""
        if isinstance(tiles, StoredTiles):
            return cls(tiles.parts, tiles)
        if tiles is not None:
            stored = StoredTiles.of(tiles, packed_tiles if engine == "packed" else None, parts, part_edges)
            return cls(stored.parts, stored, owned=[stored])
        n, n_edges = graph.vertices.agg(F.count("*"), F.sum("out_deg")).first()
        edges = graph.edges.select("src", "dst", "w")
        if both_ways:
            edges = edges.unionAll(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
        small = engine == "small" and n * state_bytes <= MOST_BROADCAST_BYTES
        parts = parts or parts_for(graph.vertices.sparkSession, n if small else n_edges or 0)
        if small:
            return cls(parts, edges=edges, small=True)
        kept = Stored.write(edges, ["src"], parts, ["src"])
        return cls(parts, edges=kept.df, owned=[kept])

    def drop(self) -> None:
        for o in self.owned:
            o.drop()
