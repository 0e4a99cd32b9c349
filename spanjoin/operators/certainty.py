"""Tests on heads alone that can prove a hit between two containers. None of them can prove a miss.

All hold only where the hulls overlap; ``decide`` checks that first. Columns are read from structs or prefixed names.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

Head = Callable[[str], Column]


def head(prefix: str) -> Head:
    """Columns ``<prefix>lo``, ``<prefix>hi``, ``<prefix>n_white``, ``<prefix>gap``."""
    return lambda name: F.col(prefix + name)


def hulls_overlap(a: Head, b: Head) -> Column:
    return (a("lo") <= b("hi")) & (b("lo") <= a("hi"))


def overlap_length(a: Head, b: Head) -> Column:
    return F.least(a("hi"), b("hi")) - F.greatest(a("lo"), b("lo")) + 1


def t_black_black(a: Head, b: Head) -> Column:
    """Neither has white cells."""
    return (a("n_white") == 0) & (b("n_white") == 0)


def _longer(a: Head, b: Head) -> Column:
    return (a("n_white") == 0) & (a("hi") - a("lo") + 1 > b("gap"))


def t_longer_than_gap(a: Head, b: Head) -> Column:
    """A black one doesn't fit into any gap of the other."""
    return _longer(a, b) | _longer(b, a)


def _covers_end(a: Head, b: Head) -> Column:
    return (a("n_white") == 0) & (b("lo").between(a("lo"), a("hi")) | b("hi").between(a("lo"), a("hi")))


def t_black_hits_end(a: Head, b: Head) -> Column:
    """A black one holds the other's first or last cell, which is black."""
    return _covers_end(a, b) | _covers_end(b, a)


def t_shared_end(a: Head, b: Head) -> Column:
    """An end cell of both is the same; ends are black."""
    return (a("lo") == b("lo")) | (a("hi") == b("hi")) | (a("lo") == b("hi")) | (a("hi") == b("lo"))


def t_too_little_white(a: Head, b: Head) -> Column:
    """The white cells of both don't fill the overlap."""
    return a("n_white") + b("n_white") < overlap_length(a, b)


TESTS = {
    "black_black": t_black_black,
    "longer_than_gap": t_longer_than_gap,
    "black_hits_end": t_black_hits_end,
    "shared_end": t_shared_end,
    "too_little_white": t_too_little_white,
}


def decide(a: Head, b: Head) -> Column:
    """True: a hit for sure. False: the hulls overlap, but nothing is proven; or they don't overlap."""
    proven = F.lit(False)
    for test in TESTS.values():
        proven = proven | test(a, b)
    return hulls_overlap(a, b) & proven


def decided_arrays(a: dict, b: dict):
    """``decide`` over NumPy arrays ``lo``, ``hi``, ``n_white`` and ``gap`` of containers whose hulls overlap."""
    black_a, black_b = a["n_white"] == 0, b["n_white"] == 0
    proven = black_a & black_b
    for x, y, black in ((a, b, black_a), (b, a, black_b)):
        holds_end = ((y["lo"] >= x["lo"]) & (y["lo"] <= x["hi"])) | ((y["hi"] >= x["lo"]) & (y["hi"] <= x["hi"]))
        proven |= black & ((x["hi"] - x["lo"] + 1 > y["gap"]) | holds_end)
    proven |= (a["lo"] == b["lo"]) | (a["hi"] == b["hi"]) | (a["lo"] == b["hi"]) | (a["hi"] == b["lo"])
    return proven | (a["n_white"] + b["n_white"] < np.minimum(a["hi"], b["hi"]) - np.maximum(a["lo"], b["lo"]) + 1)


def reason(a: Head, b: Head) -> Column:
    """The first test that fires, else null."""
    out = F.lit(None).cast("string")
    for name, test in reversed(TESTS.items()):
        out = F.when(test(a, b), name).otherwise(out)
    return F.when(hulls_overlap(a, b), out)
