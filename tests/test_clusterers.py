import itertools

import numpy as np
import pytest

from sensegroup.operators import affinity, baselines, components, hac, similarity, tri_stage
from sensegroup.config import RunConfig, all_configs, legal_configs


def slow(sim, threshold, linkage):
    """Agglomeration from scratch at every step."""
    groups = [[i] for i in range(len(sim))]
    while True:
        best = None
        for a, b in itertools.combinations(range(len(groups)), 2):
            values = [sim[i, j] for i in groups[a] for j in groups[b]]
            v = round({"single": max, "complete": min, "average": lambda x: sum(x) / len(x)}[linkage](values), 9)
            key = (-v, min(groups[a]), min(groups[b]))
            if v >= threshold and v > 0 and (best is None or key < best[0]):
                best = key, a, b
        if best is None:
            out = np.zeros(len(sim), int)
            for g in groups:
                out[g] = min(g)
            return out.tolist()
        _, a, b = best
        groups[a] += groups.pop(b)


@pytest.mark.parametrize("linkage", ["single", "complete", "average"])
def test_linkages_against_the_slow_form(linkage):
    rng = np.random.default_rng(7)
    for n in (2, 5, 12, 25):
        x = rng.random((n, 6)) * (rng.random((n, 6)) < 0.5)
        sim = hac.similarities(x)
        for t in (0.2, 0.6, 0.9):
            assert hac.labels_of(n, hac.merges(x, t, linkage)).tolist() == slow(sim, t, linkage)


def test_chain():
    sim = np.zeros((4, 4))
    for i in range(3):
        sim[i, i + 1] = sim[i + 1, i] = 0.9
    x = np.zeros((4, 1))
    got = {k: hac.labels_of(4, hac.merges(x, 0.5, k, sim=sim)).tolist() for k in ("single", "complete", "average")}
    assert got == {"single": [0, 0, 0, 0], "complete": [0, 0, 2, 2], "average": [0, 0, 2, 2]}


def test_profile_is_the_cosine_of_sums():
    x = np.array([[1.0, 0], [0.9, 0.1], [0, 1.0], [0.1, 0.9]])
    log = hac.merges(x, 0.0, "profile")
    a, b = x[:2].sum(0), x[2:].sum(0)
    assert [l[:2] for l in log] == [(0, 1), (2, 3), (0, 2)] and log[-1][2] == pytest.approx(a @ b / np.linalg.norm(a) / np.linalg.norm(b))


def some_vectors(spark, seed=5, n=30):
    rng = np.random.default_rng(seed)
    rows = [(q, i, int(c), float(w)) for q in (1, 2) for i in range(n) for c, w in zip(rng.choice(12, 4, replace=False), rng.random(4).round(3) + 0.01)]
    vectors = spark.createDataFrame(rows, "query_id long, item_id long, concept_id long, weight double")
    items = spark.createDataFrame([(q, i) for q in (1, 2) for i in range(n + 1)], "query_id long, item_id long")
    return vectors, items


def parts(df):
    return {(r.query_id, r.item_id): r.cluster_id for r in df.collect()}


def test_engines_cuts_and_components_agree(spark):
    vectors, items = some_vectors(spark)
    for linkage in ("single", "complete", "average"):
        grouped = parts(hac.hac(vectors, items, 0.5, linkage))
        assert grouped == parts(hac.hac(vectors.repartition(5), items, 0.5, linkage, engine="rounds"))
        cut = hac.cut(hac.dendrogram(vectors, linkage), items, [0.5, 1.1])
        assert grouped == parts(cut.filter("threshold = 0.5"))
        assert all(k[1] == c for k, c in parts(cut.filter("threshold = 1.1")).items())
        assert grouped[1, 30] == 30
    assert parts(hac.hac(vectors, items, 0.5, "single")) == parts(components.components(items, similarity.cosine_pairs(vectors, 0.5)))
    with pytest.raises(ValueError):
        hac.hac(vectors, items, 0.5, "ward", engine="rounds")
    assert parts(hac.hac(vectors, items, 0.0, "average", n_clusters=7)) == parts(hac.hac(vectors, items, 0.0, "average", 7, "rounds"))


def test_profile_linkage_by_rounds_on_separate_groups(spark):
    rng = np.random.default_rng(4)
    rows = [(1, i, int(5 * (i % 4) + c), float(w)) for i in range(40) for c, w in enumerate(rng.random(5) + 1)]
    vectors = spark.createDataFrame(rows, "query_id long, item_id long, concept_id long, weight double")
    items = vectors.select("query_id", "item_id").distinct()
    grouped = parts(hac.hac(vectors, items, 0.5, "profile"))
    assert grouped == parts(hac.hac(vectors, items, 0.5, "profile", engine="rounds")) and len(set(grouped.values())) == 4


def test_groups_too_large_for_a_task_are_refused_before_allocation():
    with pytest.raises(ValueError):
        hac.dense_rows(np.arange(hac.MAX_GROUP + 1), np.zeros(hac.MAX_GROUP + 1, int), np.ones(hac.MAX_GROUP + 1))
    with pytest.raises(ValueError):
        hac.dense_rows(np.repeat(np.arange(1000), 200), np.arange(200_000), np.ones(200_000))


def test_affinity_by_rounds_sends_the_same_messages(spark):
    vectors, items = some_vectors(spark, 3, 9)
    for preference in (0.4, "median"):
        dense = {(r.query_id, r.item_id): (r.cluster_id, r.exemplar) for r in affinity.affinity(vectors, items, preference, max_iter=10).collect()}
        edges = {(r.query_id, r.item_id): (r.cluster_id, r.exemplar) for r in affinity.affinity_rounds(vectors, items, preference, max_iter=10).collect()}
        assert dense == edges


def test_pruned_pairs_are_all_pairs(spark):
    vectors, _ = some_vectors(spark, 9)
    for t in (0.1, 0.5, 0.9):
        full, pruned = ({(r.query_id, r.i, r.j): r.sim for r in similarity.cosine_pairs(vectors, t, p).collect()} for p in (None, "prefix"))
        assert full.keys() == pruned.keys() and all(abs(full[k] - pruned[k]) < 1e-12 for k in full)
    near = similarity.cosine_pairs(vectors, 0.5, "lsh").count()
    assert 0 < near <= similarity.cosine_pairs(vectors, 0.5).count()


def test_cosine_worked_values(spark):
    rows = [(1, 1, 1, 1.0), (1, 1, 2, 2.0), (1, 2, 1, 2.0), (1, 2, 2, 1.0), (1, 3, 9, 1.0)]
    got = similarity.cosine_pairs(spark.createDataFrame(rows, "query_id long, item_id long, concept_id long, weight double")).collect()
    assert [(r.i, r.j, round(r.sim, 12)) for r in got] == [(1, 2, 0.8)]


def test_affinity_on_graded_blocks(spark):
    s = np.zeros((6, 6))
    for o in (0, 3):
        for a, b, v in ((0, 1, 0.95), (0, 2, 0.9), (1, 2, 0.8)):
            s[o + a, o + b] = s[o + b, o + a] = v
    for p in (0.3, 0.5, 0.7):
        got, ok = affinity.propagate(s, p)
        assert got.tolist() == [0, 0, 0, 3, 3, 3] and ok
    blocks = np.kron(np.eye(2), np.ones((3, 3)))
    a, b = affinity.propagate(blocks)[0].tolist(), affinity.propagate(blocks)[0].tolist()
    assert a == b


def test_stages_are_nested_and_items_complete(spark):
    vectors, items = some_vectors(spark)
    tags = vectors.filter("concept_id < 4")
    neighbours = spark.createDataFrame([(c, (c + 1) % 12, 1, 1) for c in range(0, 12, 2)], "concept_id long, neighbour long, n long, out_degree long")
    idf = spark.createDataFrame([(c, 1.0) for c in range(12)], "concept_id long, idf double")
    rows = tri_stage.tri_stage(items, tags, vectors, neighbours, idf, RunConfig(tag_sim=0.9, text_sim=0.7, expand_sim=0.6)).collect()
    stage = {s: {(r.query_id, r.item_id): r.cluster_id for r in rows if r.stage == s} for s in (1, 2, 3)}
    assert all(len(stage[s]) == 62 for s in stage)
    for fine, coarse in ((1, 2), (2, 3)):
        above = {}
        for k, c in stage[fine].items():
            assert above.setdefault((k[0], c), stage[coarse][k]) == stage[coarse][k]
    counts = [len({(k[0], c) for k, c in stage[s].items()}) for s in (1, 2, 3)]
    assert counts == sorted(counts, reverse=True)


def test_expansion_weights(spark):
    vectors = spark.createDataFrame([(1, 1, 10, 4.0), (1, 1, 20, 1.0)], "query_id long, item_id long, concept_id long, weight double")
    neighbours = spark.createDataFrame([(10, 11, 3, 2), (10, 12, 1, 2)], "concept_id long, neighbour long, n long, out_degree long")
    idf = spark.createDataFrame([(11, 0.5), (12, 2.0)], "concept_id long, idf double")
    got = {w: {r.concept_id: r.weight for r in tri_stage.expand(vectors, neighbours, idf, w).collect()} for w in ("share", "inherit", "recompute")}
    assert got == {"share": {11: 2.0, 12: 2.0, 20: 1.0}, "inherit": {11: 4.0, 12: 4.0, 20: 1.0}, "recompute": {11: 1.5, 12: 2.0, 20: 1.0}}
    kept = {r.concept_id for r in tri_stage.expand(vectors, neighbours, idf, keep_source=True).collect()}
    assert kept == {10, 11, 12, 20}


def test_hybrid_limits(spark):
    vectors, items = some_vectors(spark, 2, 10)
    features = spark.createDataFrame([(q, i, [float(i % 3 == k) for k in range(3)]) for q in (1, 2) for i in range(10)], "query_id long, item_id long, vector array<double>")
    only_text = baselines.fused_pairs(vectors, features, mix=0.0, hops=0)
    assert {(r.i, r.j): round(r.sim, 9) for r in only_text.filter("query_id = 1 AND sim > 0").collect()} == {(r.i, r.j): round(r.sim, 9) for r in similarity.cosine_pairs(vectors).filter("query_id = 1").collect()}
    begun, both = parts(hac.hac(vectors, items, 0.5)), parts(baselines.hybrid(vectors, features, items, "two_phase", 0.5, 0.9))
    above = {}
    for k, c in begun.items():
        assert above.setdefault((k[0], c), both[k]) == both[k]


def test_grid():
    assert len(all_configs()) == 27 and len(legal_configs()) == 19
    assert [c.clusterer for c in legal_configs()].count("tri_stage") == 1


def test_ablations_have_a_run_without_the_query_context(spark, monkeypatch):
    from sensegroup.plans import workloads

    seen = []

    def stages(self, cfg, context="sibling"):
        seen.append(context)
        return self.spark.createDataFrame([(0, 1, 1, 3)], "query_id long, item_id long, cluster_id long, stage int")

    monkeypatch.setattr(workloads.Study, "stages", stages)
    table = workloads.w41_ablations(spark, "/root/testdata/sf0.001")
    assert {"no query context", "stages (1, 2, 3)", "no list rule"} <= {r.method for r in table.select("method").distinct().collect()}
    assert seen.count("sibling_image") == 1
