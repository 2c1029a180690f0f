"""Which of the equivalent plans to take, by size."""

from __future__ import annotations

import os

#: Values of a point set that the driver may hold; bytes of prototypes that may be broadcast; entries of an
#: affinity that the driver may hold; prototypes of a full-scale fit.
LOCAL_VALUES, BROADCAST_BYTES, DRIVER_ENTRIES, MOST_PROTOTYPES = 40_000_000, 256 << 20, 50_000_000, 20_000


def choose_runtime(n: int, d: int) -> str:
    return "local" if n * max(d, 1) <= LOCAL_VALUES else "spark"


#: Numbers that a pass holds of a point beside its vector: ids, weights and distances of five prototypes, and two sums.
LINK_VALUES = 17


def choose_place(n: int, d: int) -> str:
    """Where a fit's points are: on the driver only if their links are within its bound, too."""
    return choose_runtime(n, d + LINK_VALUES)


def threads() -> int:
    """Threads of a pass on the driver; a task of Spark's has one core."""
    from pyspark import TaskContext

    return 1 if TaskContext.get() else min(4, os.cpu_count() or 1)


def choose_links(n: int, m: int, d: int) -> str:
    """broadcast: all prototypes in each task; tiles: (partition, tile of prototypes) tasks and a merge of their best."""
    return "broadcast" if m * d * 8 <= BROADCAST_BYTES else "tiles"


def choose_bounds(d: int) -> bool:
    """Whether distances are bounded first: below some 128 entries one matrix product over all pairs costs less than the bounds."""
    return d >= 128


def choose_components(entries: int) -> str:
    return "driver" if entries <= DRIVER_ENTRIES else "distributed"


def choose_prototypes(n: int, k: int) -> tuple[int, bool]:
    """floor(sqrt(n k)) within the bound, and whether the bound cut it."""
    import math

    m = math.isqrt(n * k)
    return min(m, MOST_PROTOTYPES), m > MOST_PROTOTYPES


def choose_mode(n: int, d: int, budget: float = 1e13) -> str:
    """fit: all passes over all points; sample: fit on a uniform sample, then one assignment scan."""
    m, _ = choose_prototypes(n, 10)
    return "fit" if n * m * max(1, d) * 40 <= budget * 40 else "sample"


def explain(n: int, d: int, k: int, m: int | None = None) -> str:
    m = m or choose_prototypes(n, k)[0]
    return f"runtime={choose_runtime(n, d)} links={choose_links(n, m, d)} components={choose_components(m * 30)} mode={choose_mode(n, d)} m={m}"
