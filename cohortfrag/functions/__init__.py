"""Column functions on tree numbers, similarities and vectors; all of them stay in the JVM."""

from .numbers import common_levels, depth, level_code, parent_number, path_numbers, tree_path_len
from .similarity import cosine, cosine_similarity, from_path_len, numeric_similarity, radius, set_similarity, weighted

__all__ = [
    "common_levels", "cosine", "cosine_similarity", "depth", "from_path_len", "level_code", "numeric_similarity", "parent_number",
    "path_numbers", "radius", "set_similarity", "tree_path_len", "weighted",
]
