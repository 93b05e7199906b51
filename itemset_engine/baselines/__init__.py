"""The miners that compact growth is compared with; each returns the same ``(itemset, size, support)``."""

from __future__ import annotations

from functools import partial

from ..operators.growth import compact_growth, hybrid_growth, projected_growth
from ..operators.relational import apriori, brute_force, mllib_growth, partitioned_growth, topdown

pointer_growth = partial(compact_growth, kernel="pointer")
tiny_growth = partial(compact_growth, kernel="tiny")
counttree_growth = partial(compact_growth, kernel="counttree")
array_growth = partial(compact_growth, kernel="array")
ordered_nocond_growth = partial(compact_growth, kernel="ordered_nocond")
vertical_growth = partial(compact_growth, kernel="vertical")
ascending_growth = partial(compact_growth, kernel="ascending")
patricia_growth = partial(compact_growth, kernel="patricia")
compact_bytes_growth = partial(compact_growth, kernel="compact_bytes")

MINERS = {
    "compact_growth": compact_growth, "compact_bytes_growth": compact_bytes_growth, "projected_growth": projected_growth, "hybrid_growth": partial(hybrid_growth, budget=2_000),
    "apriori": apriori, "topdown": topdown, "pointer_growth": pointer_growth, "partitioned_growth": partitioned_growth, "tiny_growth": tiny_growth, "counttree_growth": counttree_growth,
    "array_growth": array_growth, "ordered_nocond_growth": ordered_nocond_growth, "vertical_growth": vertical_growth, "ascending_growth": ascending_growth, "patricia_growth": patricia_growth,
    "brute_force": partial(brute_force, max_size=6), "mllib_growth": mllib_growth,
}
