"""Physical arrays and the mappings between them and lists of (index, value) pairs."""

from tilecomp.storage.arrays import BlockVector, Coord, LocalDense, LocalVector, Tiled
from tilecomp.storage.mappings import BlockArray, PackedTiled, RowMatrix, SparseTiled, choose_storage, convert, register_storage, retile

__all__ = ["BlockArray", "BlockVector", "Coord", "LocalDense", "LocalVector", "PackedTiled", "RowMatrix", "SparseTiled", "Tiled", "choose_storage", "convert", "register_storage", "retile"]
