"""Conversion of an edge table into curve-ordered tiles."""

from tilegraph.tiling.encode import choose, decode, pack
from tilegraph.tiling.fill import Tiles, assign_blocks, build_index, fill_tiles
from tilegraph.tiling.store import read_tiles, source_index, tile_catalog, write_tiles

__all__ = ["Tiles", "assign_blocks", "build_index", "choose", "decode", "fill_tiles", "pack", "read_tiles", "source_index", "tile_catalog", "write_tiles"]
