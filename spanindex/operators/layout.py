"""Closed-form arithmetic of tree layouts: plain integers, O(M) at most."""

from __future__ import annotations


def height(n_slots: int) -> int:
    return max(0, n_slots - 1).bit_length()


def partition_sizes(n_slots: int, m: int) -> list[int]:
    """Slots of each of m (a power of two) slices by repeated halving, the left half taking the odd one."""
    if m < 1 or m & (m - 1):
        raise ValueError("the number of partitions must be a power of two")
    sizes = [n_slots]
    while len(sizes) < m:
        sizes = [part for n in sizes for part in (n - n // 2, n // 2)]
    return sizes


def floor_bounds(n_slots: int, m: int) -> list[int]:
    """The other assignment in use: slice i ends at floor((i + 1) * n / m).  Sizes differ from those of halving."""
    cuts = [i * n_slots // m for i in range(m + 1)]
    return [b - a for a, b in zip(cuts[:-1], cuts[1:], strict=True)]


def crown(n_slots: int, m: int) -> list[tuple[int, int, int, int]]:
    """(node_key, depth, first slot, last slot + 1) of the top of the tree, down to the m slices' roots; empty spans left out."""
    rows, level = [], [(1, 0, n_slots)]
    for depth in range(m.bit_length()):
        rows += [(key, depth, p, q) for key, p, q in level if p < q]
        level = [child for key, p, q in level if q - p > 1 for child in ((2 * key, p, p + (q - p) - (q - p) // 2), (2 * key + 1, p + (q - p) - (q - p) // 2, q))]
    return rows


def path_keys(slot: int, h: int) -> list[int]:
    """Nodes from the root to a slot's leaf in the power-of-two layout."""
    return [(1 << (h - j)) + (slot >> j) for j in range(h + 1)]
