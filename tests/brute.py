"""Exponential reference solutions for tiny inputs."""

import itertools
import math


def partitions(items):
    """All set partitions."""
    if not items:
        yield []
        return
    first, rest = items[0], items[1:]
    for p in partitions(rest):
        for i in range(len(p)):
            yield [*p[:i], [first, *p[i]], *p[i + 1 :]]
        yield [[first], *p]


def box_loss(groups):
    total = 0.0
    for g in groups:
        d = len(g[0])
        total += len(g) * sum(max(p[i] for p in g) - min(p[i] for p in g) for i in range(d))
    return total


def best_partition(points, k):
    return min(box_loss(p) for p in partitions(points) if len(p) <= k)


def best_runs(xs, ws, k, min_size=0):
    """Least cost of partitions of sorted values into at most k runs."""
    n, best = len(xs), math.inf
    for j in range(1, min(k, n) + 1):
        for cuts in itertools.combinations(range(1, n), j - 1):
            ends = [0, *cuts, n]
            runs = list(itertools.pairwise(ends))
            if all(sum(ws[a:b]) >= min_size for a, b in runs):
                best = min(best, sum(sum(ws[a:b]) * (xs[b - 1] - xs[a]) for a, b in runs))
    return best


def ring():
    """A closed chain of 8 points, steps of .1 around a square."""
    return [(0, 0), (0.1, 0), (0.2, 0), (0.2, 0.1), (0.2, 0.2), (0.1, 0.2), (0, 0.2), (0, 0.1)]
