"""Chains, moves and whole queries against a plain reference, and both ways of the planted graph."""

import random
from fractions import Fraction
from itertools import combinations

import pytest

from spangraph.operators import measures, refine, seeding, view
from spangraph.schemas import Window
from spangraph.sources.graphs import planted
from spangraph.sources.tables import from_rows


def reference_scores(v, tri, com):
    """Cohesion of each vertex by sets of ticks, in parts per billion."""
    out = {}
    for x in v:
        mine = [t for t in tri if x in t[0]]
        t_all, vt = sum(len(k) for _, k in mine), {}
        t_in, vo = 0, {}
        for ids, ticks in mine:
            others = ids - {x}
            for u in others:
                vt.setdefault(u, set()).update(ticks)
            if all(com[u] == com[x] for u in others):
                t_in += len(ticks)
            if all(com[u] != com[x] for u in others):
                for u in others:
                    vo.setdefault(u, set()).update(ticks)
        rest = sum(len(v[u]) for u in v if u != x and com[u] == com[x]) + sum(map(len, vo.values()))
        out[x] = int(Fraction(10**9 * t_in * sum(map(len, vt.values())), t_all * rest)) if t_in else 0
    return out


def reference_communities(v, tri, com, theta=Fraction(1, 100)):
    """Rounds of best moves from ``com``, each gain by scoring the whole partition anew."""
    total = sum(reference_scores(v, tri, com).values())
    trace, best = [total], (total, com)
    while True:
        moves = {}
        for x in sorted(v):
            near = {com[u] for ids, _ in tri if x in ids for u in ids} - {com[x]}
            options = [(b, True) for b in near] + ([(-1 - x, False)] if sum(com[u] == com[x] for u in v) > 1 else [])
            gains = [(sum(reference_scores(v, tri, com | {x: b}).values()) - total, transfer, -b) for b, transfer in options]
            if gains and max(gains)[0] > 0:
                moves[x] = -max(gains)[2]
        if not moves:
            return trace, best
        after = {x: moves.get(x, com[x]) for x in v}
        com = {x: min(u for u in v if after[u] == after[x]) for x in v}
        new = sum(reference_scores(v, tri, com).values())
        trace.append(new)
        if new > best[0]:
            best = new, com
        if new <= total if total == 0 else new - total < theta * total:
            return trace, best
        total = new


@pytest.mark.parametrize("seed", [1, 2])
def test_refinement_is_the_reference(spark, seed):
    rng = random.Random(seed)
    spans = {i: (rng.randint(0, 3), rng.randint(5, 9)) for i in range(10)}
    edges = [(a, b, s, s + rng.randint(1, 6)) for a, b in combinations(range(10), 2) if rng.random() < 0.55 for s in [rng.randint(0, 5)]]
    win = Window(1, 8)
    ticks = lambda s, f: set(range(max(s, 1), min(f, 8) + 1))
    v = {i: ticks(*x) for i, x in spans.items() if ticks(*x)}
    e = {frozenset((a, b)): ticks(s, f) for a, b, s, f in edges if ticks(s, f)}
    tri = []
    for ids in combinations(sorted(v), 3):
        sides = [frozenset(p) for p in combinations(ids, 2)]
        if all(s in e for s in sides) and (k := set.intersection(*(e[s] for s in sides))):
            tri.append((set(ids), k))
    prep = measures.prepare(view.window_view(from_rows(spark, [(i, *x) for i, x in spans.items()], edges), win))
    labels = {i: min(j for j in v if j % 4 == i % 4) for i in v}
    trace, (score, com) = reference_communities(v, tri, labels)
    got = refine.refine(prep, spark.createDataFrame(list(labels.items()), "id long, com long"))
    assert [x["ppb_sum"] for x in got.trace] == trace and got.ppb_sum == score and got.converged and len(trace) > 1
    assert {r.id: r.com for r in got.labels.collect()} == com


def test_a_long_chain_ends(spark):
    n = 300
    prep = measures.prepare(view.window_view(from_rows(spark, [(i, 0, 3) for i in range(n)], [(i, i + 1, 0, 3) for i in range(n - 1)]), Window(0, 3)))
    stars = {r.id: r.hub for r in seeding.seed_stars(prep, try_local=2).collect()}
    # no triangles: ranks go by degree, then the least id
    order, hubs = sorted(range(n), key=lambda i: (-(2 - (i in (0, n - 1))), i)), set()
    for i in order:
        if not {i - 1, i + 1} & hubs:
            hubs.add(i)
    assert {i for i, h in stars.items() if i == h} == hubs
    assert seeding.check_stars(prep, seeding.seed_stars(prep, try_local=2)).first().asDict() == {"hubs_touching": 0, "rims_off_hub": 0, "rims_with_better_hub": 0}


def test_planted_by_residues_is_planted_by_pairs(spark, sf):
    rows = lambda g: sorted(tuple(r) for r in g.edges.select("src", "dst", "s", "f").collect())
    assert rows(planted(spark, sf, True)) == rows(planted(spark, sf, False)) != []


def test_instances_of_spans(spark):
    g = from_rows(spark, [(1, 0, 2), (1, 5, 9), (2, 0, 9)], [(1, 2, 1, 6)])
    made = view.instances(g)
    at = lambda i, k: i * 2**20 + k
    assert sorted(tuple(r) for r in made.edges.select("src", "dst", "s", "f").collect()) == [(at(1, 0), at(2, 0), 1, 2), (at(1, 1), at(2, 0), 5, 6)]
