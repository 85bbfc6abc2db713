"""Clique kernels of one root: its later neighbours and the arcs among them, as bit masks. No clique is kept.

A root's state is one mask for each later neighbour, so a task needs memory for one root at a time.
"""

from __future__ import annotations

import random
from collections import Counter


def masks(outs: list[int], inner: list[list[int]]) -> list[int]:
    """Bit j of mask i: outs[i] and outs[j] are adjacent, j > i. inner[i] lists the neighbours of outs[i] among outs."""
    at = {v: i for i, v in enumerate(outs)}
    return [sum(1 << at[w] for w in near if at[w] > i) for i, near in enumerate(inner)]


def picks(order: str, seed: int = 1):
    """A function from a mask to its bits in the order in which cliques are visited."""
    rng = random.Random(seed)

    def down(mask):
        while mask:
            j = mask.bit_length() - 1
            mask ^= 1 << j
            yield j

    def up(mask):
        while mask:
            low = mask & -mask
            mask ^= low
            yield low.bit_length() - 1

    def mixed(mask):
        js = list(up(mask))
        rng.shuffle(js)
        return js

    return {"reverse": down, "forward": up, "id": up, "shuffle": mixed}[order]


def turns(n: int, order: str, seed: int = 1) -> list[int]:
    """The order in which n ranked roots are visited."""
    out = list(range(n))
    if order == "shuffle":
        random.Random(seed).shuffle(out)
    return out[::-1] if order == "reverse" else out


def each(masks: list[int], size: int, pick):
    """Index lists of all cliques of `size` among the neighbours, in the order of pick."""
    if size == 0:
        yield []
        return
    stack = [(iter(pick((1 << len(masks)) - 1)), (1 << len(masks)) - 1)]
    path: list[int] = []
    while stack:
        bits, cand = stack[-1]
        j = next(bits, None)
        if j is None:
            stack.pop()
            if path:
                path.pop()
            continue
        if len(path) + 1 == size:
            yield [*path, j]
            continue
        sub = cand & masks[j]
        if sub.bit_count() >= size - len(path) - 1:
            path.append(j)
            stack.append((iter(pick(sub)), sub))


def count(masks: list[int], size: int, among: int | None = None) -> int:
    """Number of cliques of `size` among the neighbours, or those of the mask `among`; the last level is counted without being listed."""

    def inside(cand: int, need: int) -> int:
        if need == 1:
            return cand.bit_count()
        total = 0
        while cand.bit_count() >= need:
            j = (cand & -cand).bit_length() - 1
            cand ^= 1 << j
            total += inside(cand & masks[j], need - 1)
        return total

    return 1 if size == 0 else inside((1 << len(masks)) - 1 if among is None else among, size)


def widest(masks: list[int], known: int = 0, sizes: list[int] | None = None, start: int = 0) -> int:
    """Size of the largest clique among the neighbours, if above `known`; else `known`. sizes: members that each neighbour stands for; start: those of the root."""
    best = known

    def weight(cand: int) -> int:
        if sizes is None:
            return cand.bit_count()
        total = 0
        while cand:
            low = cand & -cand
            cand ^= low
            total += sizes[low.bit_length() - 1]
        return total

    def inside(cand: int, size: int) -> None:
        nonlocal best
        best = max(best, size)
        left = weight(cand)
        while cand and size + left > best:
            j = (cand & -cand).bit_length() - 1
            cand ^= 1 << j
            own = 1 if sizes is None else sizes[j]
            left -= own
            inside(cand & masks[j], size + own)

    inside((1 << len(masks)) - 1, start)
    return best


def pour(root: int, outs: list[int], masks: list[int], k: int, loads, pick) -> None:
    """Gives one unit to the least loaded member (lowest number on ties) of each clique of the root, one clique after the other."""
    if k == 1:
        loads[root] += 1
        return
    if k == 3:  # the same visits without a path for each triangle
        for i in pick((1 << len(masks)) - 1):
            if masks[i]:
                u = outs[i]
                for j in pick(masks[i]):
                    best, low, v = root, loads[root], outs[j]
                    r = loads[u]
                    if r < low or r == low and u < best:
                        best, low = u, r
                    r = loads[v]
                    if r < low or r == low and v < best:
                        best, low = v, r
                    loads[best] = low + 1
        return
    for path in each(masks, k - 1, pick):
        best, low = root, loads[root]
        for j in path:
            v = outs[j]
            r = loads[v]
            if r < low or r == low and v < best:
                best, low = v, r
        loads[best] += 1


def last_places(root: int, outs: list[int], masks: list[int], k: int, place) -> Counter:
    """How many cliques of the root have their last member at each place; vertices without a place are in no clique."""
    own = place.get(root, 0)
    return Counter(max([own, *(place[outs[j]] for j in path)]) for path in each(masks, k - 1, picks("forward")))
