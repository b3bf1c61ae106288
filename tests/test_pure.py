"""Codes, deletions, formulas and parameters, without Spark."""

import itertools
import random

import pytest

from edgemine.functions import analysis, fingerprint
from edgemine.functions.canonical import bridges, canonical, connected_deletions
from edgemine.model import MiningParams, primes
from edgemine.operators.matching import Pattern, is_beta_isomorphic, least_cost, pattern_contains
from edgemine.sources.generator import SyntheticPlan, graph, parse_name


def random_graph(draw: random.Random, n: int, labels: int):
    vlabels = [draw.randrange(labels) for _ in range(n)]
    edges = [(draw.randrange(v), v, draw.randrange(2)) for v in range(1, n)]
    for s, d in itertools.combinations(range(n), 2):
        if draw.random() < 0.3 and not any(e[:2] == (s, d) for e in edges):
            edges.append((s, d, draw.randrange(2)))
    return vlabels, edges


def moved(vlabels, edges, order):
    labels = [0] * len(vlabels)
    for v, k in enumerate(order):
        labels[k] = vlabels[v]
    return labels, [(order[s], order[d], l) for s, d, l in edges]


def isomorphic(a, b):
    (va, ea), (vb, eb) = a, b
    want = {(min(s, d), max(s, d), l) for s, d, l in eb}
    return len(va) == len(vb) and any(
        all(va[k] == vb[p[k]] for k in range(len(va))) and {(min(p[s], p[d]), max(p[s], p[d]), l) for s, d, l in ea} == want for p in itertools.permutations(range(len(va)))
    )


def test_equal_codes_are_isomorphism():
    draw = random.Random(1)
    for _ in range(150):
        n = draw.randint(2, 5)
        a, b = random_graph(draw, n, 2), random_graph(draw, n, 2)
        order = list(range(n))
        draw.shuffle(order)
        assert canonical(*a) == canonical(*moved(*a, order))
        assert (canonical(*a) == canonical(*b)) == isomorphic(a, b)


def test_deletions_of_paths_cycles_and_stars():
    for m in range(2, 7):
        assert len(connected_deletions([0] * (m + 1), [(k, k + 1, 0) for k in range(m)])) == 2
        assert len(connected_deletions([0] * (m + 1), [(0, k, 0) for k in range(1, m + 1)])) == m
    for m in range(3, 7):
        assert len(connected_deletions([0] * m, [(k, (k + 1) % m, 0) for k in range(m)])) == m
        assert not bridges(m, [(k, (k + 1) % m, 0) for k in range(m)])
    assert bridges(4, [(0, 1, 0), (1, 2, 0), (0, 2, 0), (2, 3, 0)]) == {3}


def test_formulas():
    assert analysis.coverage_after_runs(0.8, 3) == pytest.approx(0.992)
    assert analysis.runs_for(0.8, 0.99) == 3
    assert analysis.table_bytes(fingerprint.PAPER_MODULI) == pytest.approx(109_719_891.125)
    assert analysis.single_run_probability(fingerprint.PAPER_MODULI, 10) == 1
    assert analysis.discovery_by_size(0.8, 12)[-1] == pytest.approx(0.8, abs=1e-3)
    assert analysis.subgraph_estimate(4) == 16
    assert primes(5) == [2, 3, 5, 7, 11]


def test_planned_moduli_are_primes_near_the_space():
    moduli = fingerprint.plan_moduli(1e6, [100, 100, 50, 50, 10, 10])
    assert all(map(fingerprint.is_prime, moduli)) and 2e5 < analysis.load(moduli, 1) ** -1 < 5e6


def test_parameters_are_checked():
    for bad in (dict(gamma=0), dict(gamma=3, beta=-1), dict(gamma=3, alpha=3)):
        with pytest.raises(ValueError):
            MiningParams(**bad)


TRIANGLE = Pattern((0, 1, 2), ((0, 1, 0), (1, 2, 0), (0, 2, 0)))


def test_absence_is_not_symmetric_and_labels_count():
    part = Pattern((0, 1, 2), ((0, 1, 0),))
    assert is_beta_isomorphic(part, TRIANGLE, 2) and not is_beta_isomorphic(part, TRIANGLE, 1)
    assert pattern_contains(TRIANGLE, part) and not pattern_contains(part, TRIANGLE)
    assert least_cost(Pattern((0, 1), ((0, 1, 1),)), Pattern((0, 1), ((0, 1, 0),)), 1) == 1
    assert least_cost(Pattern((0, 1), ((0, 1, 0),)), Pattern((1, 0, 1), ((0, 1, 0), (1, 2, 0))), 5) is None


def test_generator_depends_on_seed_and_number_alone():
    plan = parse_name("D60I4T8S10L6A0.05")
    assert plan == SyntheticPlan(60, 4, 8, 10, 6, 0.05)
    assert graph(plan, 7, {}) == graph(plan, 7, {}) != graph(plan, 8, {})
