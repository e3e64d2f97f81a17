"""Links of the byte-position index against all pairs, with lists of any size."""

import numpy as np
import pytest
from loopframe.cluster.components import connected_components
from loopframe.llm.simhash import links, near_duplicates


def groups(edges, nodes):
    parent = {f: f for f in nodes}

    def find(a):
        while parent[a] != a:
            a = parent[a]
        return a

    for a, b in edges:
        parent[find(a)] = find(b)
    out = {}
    for f in nodes:
        out.setdefault(find(f), set()).add(f)
    return sorted(map(sorted, out.values()))


@pytest.mark.parametrize("list_rows", [1 << 16, 9])
def test_links_connect_what_all_pairs_connect(spark, list_rows):
    rng = np.random.default_rng(1)
    made = set()
    for base in rng.integers(0, 1 << 63, 12, dtype=np.uint64):
        for _ in range(50):
            value = int(base)
            for bit in rng.integers(0, 64, rng.integers(0, 6)):
                value ^= 1 << int(bit)
            made.add(value)
    signed = [v - (1 << 64) if v >> 63 else v for v in made]
    pairs = [(a, b) for a in signed for b in signed if a < b and ((a ^ b) % (1 << 64)).bit_count() <= 4]
    frame = spark.createDataFrame([(v,) for v in signed], "fp long")
    found = [(r["src"], r["dst"]) for r in links(frame, list_rows=list_rows).collect()]
    assert groups(found, signed) == groups(pairs, signed)


def test_a_star_of_many_neighbours_is_one_component(spark):
    edges = spark.range(1, 30_000).selectExpr("cast(0 as long) as src", "id as dst")
    assert connected_components(edges).select("label").distinct().collect()[0][0] == 0


def test_clashing_names_are_refused(spark):
    with pytest.raises(ValueError):
        near_duplicates(spark.createDataFrame([(1, "a", "b")], "doc_id long, text string, fingerprint string"))
