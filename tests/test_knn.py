"""Nearest vectors of a table of any size."""

import random

from graphprox.sources import builders


def test_nearest_vectors_by_blocks(spark, tmp_path, monkeypatch):
    """More rows than an all-pairs builder accepted, several blocks, equal vectors across them, a zero vector: the edges of a ranking of all pairs."""
    rng = random.Random(4)
    rows = [(3 * i, [float(rng.randint(-2, 2)) for _ in range(5)]) for i in range(90)] + [(1000, [0.0] * 5), (1001, None)]
    spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    monkeypatch.setattr(builders, "MAX_ALL_PAIRS", 10)
    monkeypatch.setattr(builders, "KNN_BLOCK", 30)
    monkeypatch.setattr(builders, "KNN_ROWS", 7)
    dot = lambda a, b: sum(x * y for x, y in zip(a, b))
    kept = {i: v for i, v in rows if v and any(v)}
    want = set()
    for i, v in kept.items():
        near = sorted((-round(dot(v, w) / (dot(v, v) ** 0.5 * dot(w, w) ** 0.5), 6), j) for j, w in kept.items() if j != i)[:4]
        want |= {(min(i, j), max(i, j)) for _, j in near}
    assert {(r.src, r.dst) for r in builders.embed_knn(spark, str(tmp_path), 4).edges.collect()} == want
