"""Simulated queries with given numbers of objects, essential and inessential relationships.

A query is a reduced set of relationships that some picture satisfies. `search` draws a picture, takes a sample of its
relationships and changes the sample step by step until the set's deduction has the profile asked for.
"""

from __future__ import annotations

import random

from ..functions import kernel

KINDS = ("above", "inside", "overlaps")
TYPES = 50

#: Objects, essential and inessential relationships of the ten queries of the published experiment.
PROFILES = [(4, 2, 1), (4, 3, 3), (8, 7, 1), (7, 6, 12), (10, 10, 30), (10, 10, 31), (10, 11, 30), (10, 12, 22), (14, 18, 63), (18, 23, 67)]


def implied(stated) -> frozenset[kernel.Rel]:
    return frozenset(r for r in kernel.entailed_by_graph(stated) if r[1] in KINDS)


def profile(stated) -> tuple[int, int, int]:
    """(objects, essential, inessential) of what `stated` implies."""
    known = implied(stated)
    essential = kernel.essential(known)
    return len({x for a, _, b in known for x in (a, b)}), len(essential), len(known) - len(essential)


def scene(rng: random.Random, n: int) -> list[kernel.Rel]:
    """All relationships of a random picture of n objects, which are named by their types; flat along y."""
    boxes = {}
    for name in rng.sample(range(1, TYPES + 1), n):
        x, y, z = (rng.randrange(41) for _ in range(3))
        boxes[name] = (x, x + rng.randrange(37), y, y + rng.randrange(7), z, z + rng.randrange(37))
    return sorted(kernel.relations_of_boxes(boxes, KINDS))


def search(wanted: tuple[int, int, int], seed: int, steps: int = 200_000) -> list[kernel.Rel] | None:
    """The reduction of a set with the wanted profile, or None if `steps` changes find none."""
    rng = random.Random(seed)
    gap = lambda stated: sum(abs(x - y) for x, y in zip(profile(stated), wanted, strict=True))
    left = 0
    for _ in range(steps):
        if not left:
            every = scene(rng, wanted[0])
            if len(every) < wanted[1]:
                continue
            best = frozenset(rng.sample(every, wanted[1]))
            far, left = gap(best), 60 * wanted[0]
        left -= 1
        other = set(best)
        if rng.random() < 0.7 and other:
            other.remove(rng.choice(sorted(other)))
        if rng.random() < 0.7:
            other.add(rng.choice(every))
        if (now := gap(other)) <= far:
            if now < far:
                left = 60 * wanted[0]
            best, far = frozenset(other), now
        if not far:
            return sorted(kernel.essential(implied(best)))
    return None


#: What `search` finds for PROFILES with the seeds 100, 200, ... (the next one where a seed finds none).
QUERIES = [
    "22 above 26, 31 inside 46",
    "3 above 46, 46 above 14, 48 above 3",
    "1 overlaps 28, 23 above 34, 28 overlaps 48, 32 above 1, 32 above 23, 39 above 1, 49 above 1",
    "17 above 20, 20 above 6, 20 above 36, 32 inside 17, 36 above 30, 37 above 20",
    "9 above 32, 11 above 9, 15 above 28, 15 above 45, 20 above 15, 20 above 41, 31 above 22, 32 above 20, 41 above 45, 45 above 31",
    "7 above 17, 7 above 41, 10 above 47, 23 inside 26, 25 above 7, 25 overlaps 47, 26 above 39, 29 above 10, 29 above 25, 39 above 29",
    "2 above 28, 3 above 2, 9 above 3, 9 overlaps 47, 13 overlaps 40, 28 above 13, 28 above 38, 38 above 40, 40 above 19, 40 above 48, 47 above 3",
    "3 above 38, 4 overlaps 29, 21 above 49, 29 above 31, 32 above 33, 33 above 31, 38 above 4, 38 above 29, 38 above 33, 43 above 49, 49 above 32, 49 above 38",
    "3 above 6, 3 overlaps 12, 3 overlaps 32, 4 above 3, 6 above 34, 7 above 47, 7 above 50, 12 above 32, 14 above 3, 14 above 12, 32 above 34, 34 above 7, 34 above 40, 40 above 47, 42 above 14, 47 above 22, 50 above 22, 50 above 38",
    "5 above 35, 5 above 49, 5 overlaps 30, 7 above 15, 7 above 32, 7 above 36, 9 above 35, 9 above 43, 9 overlaps 30, 11 above 49, 16 above 23, 23 above 36, 24 above 30, 26 above 9, 28 above 5, 28 overlaps 50, 30 above 23, 30 above 49, 35 above 15, 36 above 13, 43 above 7, 49 above 7, 50 above 9",
]


def queries() -> dict[int, list[kernel.Rel]]:
    """The ten queries' stated relationships, by query number from 1; objects are named by their types."""
    return {n: [(int(a), kind, int(b)) for a, kind, b in (x.split() for x in text.split(", "))] for n, text in enumerate(QUERIES, 1)}
