"""Each stage of the pipeline on its own input, against plain Python."""

from collections import Counter

import corpus_pipeline as P
from edgelane.llm.common import settle


def shingles(t):
    w = (t or "").lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}


def test_stages(spark, sf_dir, docs):
    before = docs
    for name, stage in P.STAGES:
        rows = [r.asDict() for r in before.collect()]
        out = settle(stage(spark, before, sf_dir), "test")
        kept = [r.asDict() for r in out.collect()]
        if name != P.STAGES[-1][0]:
            assert out.columns == docs.columns
        else:
            assert set(r["shard"] for r in kept) <= set(range(8))
            assert Counter(r["doc_id"] for r in rows) == Counter(r["doc_id"] for r in kept)
        n_before, n_after = Counter(r["doc_id"] for r in rows), Counter(r["doc_id"] for r in kept)
        if name != "source mix":
            assert all(n_after[i] <= n for i, n in n_before.items())
        if name == "simhash near-dedup":
            texts = [r["text"] for r in kept]
            assert len(set(texts)) == len(texts), "copies stay once"
            sets = [shingles(t) for t in texts]
            near = [(a, b) for i, a in enumerate(sets) for b in sets[i + 1 :] if a & b and len(a & b) >= 0.8 * len(a | b)]
            assert not near
            gone = [r for r in rows if r["doc_id"] not in n_after]
            own = [shingles(r["text"]) for r in rows]
            for r in gone:
                s = shingles(r["text"])
                assert sum(len(s & o) >= 0.78 * len(s | o) for o in own) > 1, "each that goes has a near copy"
        before = out


def test_run(spark, sf_dir):
    out = P.run(spark, sf_dir)
    assert "shard" in out.columns and out.count() > 0
    assert P.ORACLE_SQL is None and 4 <= len(P.STAGES) <= 5


def test_registered():
    import __spark_entry__ as entry

    q = entry.queries()
    assert q["pipeline"] is P.run
    assert sorted(int(n[2:].split("_")[0]) for n in q if n.startswith("op")) == list(range(1, 11))
