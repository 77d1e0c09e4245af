"""The probability with which growing from a vertex makes a set, and which graph on k vertices a set is."""

from __future__ import annotations

from functools import lru_cache
from itertools import combinations, permutations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T


def growth_probability(start: int, members: list[int], degree: dict[int, int], edges: list[tuple[int, int]]) -> float:
    """Over all orders of growth, by subsets as bit masks: each step draws a uniform edge of the cut, degrees counting later vertices only."""
    k = len(members)
    at = {v: i for i, v in enumerate(members)}
    near = [0] * k
    for a, b in edges:
        near[at[a]] |= 1 << at[b]
        near[at[b]] |= 1 << at[a]
    first, q = 1 << at[start], [0.0] * (1 << k)
    q[first] = 1.0
    for s in range(first, 1 << k):  # every set comes after those inside it
        if not q[s]:
            continue
        cut = sum(degree[members[i]] - (near[i] & s).bit_count() for i in range(k) if s >> i & 1)
        if cut:
            for i in range(k):
                if not s >> i & 1 and near[i] & s:
                    q[s | 1 << i] += q[s] * (near[i] & s).bit_count() / cut
    return q[-1]


@F.pandas_udf(T.DoubleType())
def growth_probability_udf(start: pd.Series, members: pd.Series, degrees: pd.Series, edges: pd.Series) -> pd.Series:
    """degrees: in the order of members; edges: (a, b) structs."""
    return pd.Series([growth_probability(v, list(s), dict(zip(s, d)), [(e["a"], e["b"]) for e in x]) for v, s, d, x in zip(start, members, degrees, edges)], dtype=float)


#: Names of the connected graphs on three and four vertices, by their sorted degrees.
NAMES = {"112": "wedge", "222": "triangle", "1113": "claw", "1122": "path", "1223": "paw", "2222": "cycle", "2233": "diamond", "3333": "clique"}


def adjacency_mask(members: list[int], edges: list[tuple[int, int]]) -> int:
    """Bit i of the mask: whether the i-th pair of members (sorted) is an edge."""
    have = {(min(a, b), max(a, b)) for a, b in edges}
    return sum(1 << i for i, pair in enumerate(combinations(sorted(members), 2)) if pair in have)


@lru_cache(100_000)
def canonical_mask(k: int, mask: int) -> int:
    """The least mask over all orders of the members: the same for isomorphic graphs."""
    pairs = list(combinations(range(k), 2))
    have = [p for i, p in enumerate(pairs) if mask >> i & 1]
    place = {p: i for i, p in enumerate(pairs)}
    return min(sum(1 << place[tuple(sorted((order[a], order[b])))] for a, b in have) for order in permutations(range(k)))


def type_name(k: int, mask: int) -> str:
    """A name for k up to 4; beyond, the canonical mask with its sorted degrees."""
    degree = [0] * k
    for i, (a, b) in enumerate(combinations(range(k), 2)):
        if mask >> i & 1:
            degree[a] += 1
            degree[b] += 1
    signature = "".join(map(str, sorted(degree)))
    return NAMES.get(signature, f"g{k}_{signature}_{canonical_mask(k, mask)}") if k <= 4 else f"g{k}_{signature}_{canonical_mask(k, mask)}"


@F.pandas_udf(T.StringType())
def graphlet_type_udf(members: pd.Series, edges: pd.Series) -> pd.Series:
    return pd.Series([type_name(len(s), adjacency_mask(list(s), [(e["a"], e["b"]) for e in x])) for s, x in zip(members, edges)], dtype=object)


def signature_type(degree_signature):
    """Names from a column with sorted degrees as text, for k of 3 and 4: no Python per row."""
    out = F.lit(None).cast("string")
    for signature, name in NAMES.items():
        out = F.when(degree_signature == signature, name).otherwise(out)
    return out


__all__ = ["adjacency_mask", "canonical_mask", "graphlet_type_udf", "growth_probability", "growth_probability_udf", "signature_type", "type_name"]
