"""Connected triples are made within a function, each once, and no triple becomes a row."""

import random
from collections import Counter
from itertools import combinations

import numpy as np
import pytest

from clonegraph.operators import baselines as BL


def some_graphs():
    r = random.Random(9)
    edges = [(f, r.randrange(n), r.randrange(n)) for f, n in enumerate((2, 3, 5, 9, 14)) for _ in range(3 * n)]
    return [*edges, *((7, 0, i) for i in range(1, 12)), (8, 4, 4)]


def brute(edges):
    """(function, a, b, c): code, of all connected triples."""
    arcs, out = {(f, x, y) for f, x, y in edges if x != y}, {}
    for f in {f for f, _, _ in arcs}:
        for t in combinations(sorted({v for g, *e in arcs if g == f for v in e}), 3):
            a, b, c = t
            code = sum(1 << i for i, (x, y) in enumerate(((a, b), (b, a), (a, c), (c, a), (b, c), (c, b))) if (f, x, y) in arcs)
            if sum(bool(code >> i & 3) for i in (0, 2, 4)) >= 2:
                out[f, *t] = code
    return out


@pytest.mark.parametrize("most", [1, 7, 1 << 20])
def test_triples_are_each_made_once(most):
    edges = [e for e in some_graphs() if e[1] != e[2]]
    parts = BL.triples(*np.array(edges, np.int64).T, most)
    fn, block, _ = next(parts)
    got = [((int(fn[a]), *(int(block[x]) for x in (a, b, c))), int(k)) for part in parts for a, b, c, k in zip(*part)]
    assert len(got) == len(dict(got)) and dict(got) == brute(edges)


def test_bags_of_graphlets_against_all_triples(spark):
    edges = some_graphs()
    words = lambda f, v: [["x", "y", "z", "zz"][(f + v) % 4]] * (v % 3)
    blocks = sorted({(f, v) for f, *e in edges for v in e} | {(9, 1)})
    g = BL.Graphs(spark.createDataFrame([(f, v, words(f, v)) for f, v in blocks], "fn_id long, block_id long, tokens array<string>"), spark.createDataFrame(edges, "fn_id long, src long, dst long"))
    tint = {(x["fn_id"], x["block_id"]): x["c"] for x in g.blocks.select("fn_id", "block_id", BL.colour(g.blocks.tokens).alias("c")).collect()}
    degree = Counter((f, v) for f, *e in edges if e[0] != e[1] for v in e)
    want = Counter()
    for (f, *t), code in brute(edges).items():
        s = BL.CANONICAL[code]
        out = min(3, sum(degree[f, v] for v in t) - 2 * code.bit_count())
        want.update([(f, f"t:{s}"), (f, f"e:{s}:{out}"), (f, f"c:{s}:{''.join(sorted(tint[f, v] for v in t))}")])
    found = BL.mix_graph(g)
    assert {(x["fn_id"], x["feature"]): x["w"] for x in found.collect()} == want
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Generate" not in plan and "MapInArrow" not in plan  # made once, whoever reads the bags
