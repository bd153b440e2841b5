"""Queries over all their rows: no window of ids, no shared beginning."""

import itertools

import numpy as np
import pandas as pd
import pytest

from fuzzyplace import catalog
from fuzzyplace.operators import network, selectivity
from fuzzyplace.operators.selectivity import edits
from tests.test_text import grams


def test_name_pairs_are_complete(spark, tmp_path):
    names = ["oak road", "oak roads", "eak road", "xyk road", "elm", "elms", "a", "", "über", "uber", "main street", "nain stret"]
    rows = [(k * 50 + c * 1000, n) for k, n in enumerate(names) for c in (0, 1)]
    spark.createDataFrame(rows, "p_partkey long, p_name string").coalesce(1).write.parquet(str(tmp_path / "part.parquet"))
    pairs = [(min(p), max(p)) for p in itertools.combinations(names, 2)]
    far = {p: edits(*p, 20) for p in pairs}
    got = {(r["a"], r["b"]): r["edits"] for r in catalog.QUERIES["edit_pairs"](spark, str(tmp_path)).collect()}
    assert got == {p: e for p, e in far.items() if e <= 3}
    shared = {p: len(set(grams(p[0])) & set(grams(p[1]))) for p in pairs}
    bound = lambda p, tau: max(map(len, p)) - 1 - (tau - 1) * 2
    got = {(r["a"], r["b"]): r["shared"] for r in catalog.QUERIES["shared_gram_filter"](spark, str(tmp_path)).collect()}
    assert got == {p: shared[p] for p in pairs if abs(len(p[0]) - len(p[1])) <= 2 and (bound(p, 2) <= 0 or shared[p] >= bound(p, 2))}
    got = {r["tau"]: (r["near"], r["violations"]) for r in catalog.QUERIES["lemma_bound_check"](spark, str(tmp_path)).collect()}
    assert got == {t: (sum(e <= t for e in far.values()), sum(e <= t and shared[p] < bound(p, t) for p, e in far.items())) for t in range(4)}


def plain_groups(nodes, k):
    """The grouping by its definition, each choice scored alone."""
    box = lambda ids: (nodes.loc[ids, ["x_hi", "y_hi"]].max() - nodes.loc[ids, ["x_lo", "y_lo"]].min().to_numpy()).to_numpy()
    free, out = list(nodes.index), {}
    for b in range(k - 1):
        left = k - 1 - b
        if len(free) <= left:
            break
        mine = [min(free, key=lambda i: (nodes.x_lo[i], nodes.y_lo[i], i))]
        free.remove(mine[0])
        centers = list(nodes.centers[mine[0]])

        def score(extra, mine=mine, free=free, left=left):
            rest = [i for i in free if i not in extra]
            e = float(len(centers))
            for i in extra:
                new = len(set(nodes.centers[i]) - set(centers))
                e = e + new if new else max(e, nodes.eta[i])
            return selectivity.config_score(e, nodes.n[mine + extra].sum(), box(mine + extra), nodes.eta[rest].sum(), nodes.n[rest].sum(), box(rest), left)

        while len(free) > left:
            best = min(free, key=lambda i: score([i]))
            if score([best]) >= score([]):
                break
            mine.append(best)
            free.remove(best)
            centers = selectivity.merge_centers(centers, nodes.centers[best])
        out |= dict.fromkeys(mine, b)
    return [out.get(i, min(k - 1, max(out.values()) + 1)) for i in nodes.index]


def test_grouping_scores_every_node():
    rng = np.random.default_rng(4)
    words = ["main", "oak road", "elm street", "harbour", "mill lane"]
    for count in (30, 70):
        x, y = rng.integers(0, 1000, (2, count)).astype(float)
        centers = [sorted(rng.choice(words, rng.integers(1, 4), replace=False)) for _ in range(count)]
        nodes = pd.DataFrame({"n": rng.integers(1, 90, count), "eta": [len(c) for c in centers], "centers": centers, "x_lo": x, "x_hi": x + rng.integers(0, 60, count), "y_lo": y, "y_hi": y + rng.integers(0, 60, count)})
        for k in (2, 4):
            assert list(selectivity.group_nodes(nodes, k)) == plain_groups(nodes, k)


def test_seeds_are_random_and_strategies_known():
    nodes = pd.DataFrame({"n": 1, "eta": 1, "centers": [[f"s{i}"] for i in range(12)], "x_lo": range(12), "x_hi": range(12), "y_lo": 0, "y_hi": 0})
    runs = {tuple(selectivity.group_nodes(nodes, 3, rng=np.random.default_rng(s))) for s in range(8)}
    assert any(r[0] != 0 for r in runs)
    with pytest.raises(ValueError):
        network.pick_landmarks(None, 4, "planar")
