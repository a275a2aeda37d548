"""Hubs and members of large buckets meet by blocks; whole results don't depend on the blocks."""

import random

import numpy as np

from howprov.llm import neardup


def test_blocks_find_the_pairs_of_a_bucket(spark, monkeypatch):
    """Two buckets of variants: all pairs of a hub and a member in different components whose sketches are alike, from a join with few rows."""
    monkeypatch.setattr(neardup, "HUB_BLOCK", 7)
    monkeypatch.setattr(neardup, "MEMBER_BLOCK", 16)
    rng, sketch = np.random.default_rng(5), neardup.sketcher()
    rows, wide, hubs = [], [], []
    for key in (1, 2):
        base = rng.integers(0, 1 << 63, 120, dtype=np.int64).astype(np.uint64) * np.uint64(2)
        for i in range(60):
            own = base.copy()
            own[rng.permutation(120)[: i % 15]] = rng.integers(0, 1 << 62, i % 15, dtype=np.int64).astype(np.uint64)
            v, n = 100 * key + i, 100 + i % 30
            wide.append((v, sketch(np.unique(own))))
            rows.append((key, v, n, 100 * key + i % 20, 60))
            if i % 3 == 0:
                hubs.append((key, v, n, 100 * key + i % 20, i // 3 + 1))
    known = spark.createDataFrame(rows, "key long, v long, n long, c long, members long")
    leads = spark.createDataFrame(hubs, "key long, hub long, hub_n long, hub_c long, nth int")
    sets = spark.createDataFrame(wide, "v long, sketch array<long>")
    of, most = {v: np.array(x).view(np.uint64) for v, x in wide}, neardup._most(85, neardup.SKETCH_SLACK)
    near = {(min(v, h), max(v, h)) for k, v, n, c, _ in rows for key, h, hn, hc, _ in hubs if k == key and c != hc and 100 * min(n, hn) >= 85 * max(n, hn)}
    alike = {(a, b) for a, b in near if int(np.bitwise_count(of[a] ^ of[b]).sum()) <= most}
    got = neardup._met_by_many(known, leads, sets, 85, neardup.SKETCH_SLACK)
    assert alike and alike < near and {tuple(r) for r in got.collect()} == alike
    assert {tuple(r) for r in neardup._met_by_one(known, leads.drop("nth"), sets, 85, neardup.SKETCH_SLACK).collect()} == alike
    assert {tuple(r) for r in neardup._met_by_many(known, leads, sets, 85, None).collect()} == near


def test_no_join_makes_a_row_for_each_pair_of_many_hubs(spark, monkeypatch):
    """A bucket of variants of one text that are under the threshold to each other: rounds with many hubs join blocks."""
    rnd, texts = random.Random(3), []
    words = [f"w{i}" for i in range(60)]
    for i in range(90):
        own = list(words)
        for at in rnd.sample(range(60), 3):
            own[at] = f"x{i}y{at}"
        texts.append((i, " ".join(own)))
    seen, cut = [], neardup.cut

    def watched(df, label):
        if label == "candidates":
            seen.append(df._jdf.queryExecution().optimizedPlan().toString())
        return cut(df, label)

    monkeypatch.setattr(neardup, "cut", watched)
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(docs, k=3, percent=85).collect()}
    sets = {i: {tuple(t.split()[j : j + 3]) for j in range(58)} for i, t in texts}
    assert got == _components({(a, b) for a in sets for b in sets if a < b and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b])}, list(sets))
    assert len(seen) > neardup.CENTRAL_ROUNDS and all("MapInArrow" in x for x in seen[neardup.CENTRAL_ROUNDS :])


def _components(links, vertices):
    least = {v: v for v in vertices}
    for _ in vertices:
        for a, b in links:
            least[a] = least[b] = min(least[a], least[b])
    return least
