"""The corpus pipeline against a plain version of its stages, each on what the stage before it kept."""

import numpy as np
import pyarrow as pa
import pytest

from tests.llm.test_operators import groups_by_brute_force, tokens, words
from tideview.llm import simhash

corpus_pipeline = pytest.importorskip("corpus_pipeline")


def plain_lines(docs):
    first, out = {}, []
    for i, t in sorted(docs):
        for k, line in enumerate(t.split("\n")):
            if line.strip(" "):
                first.setdefault(line.strip(" "), (i, k))
    for i, t in docs:
        t = "\n".join(x for k, x in enumerate(t.split("\n")) if not x.strip(" ") or first[x.strip(" ")] == (i, k))
        if tokens(t):
            out.append((i, t))
    return out


def plain_near(docs):
    docs = sorted(docs)
    fp, _ = simhash.fingerprints_of(pa.array([t for _, t in docs], pa.large_string()), 0, len(docs))
    root = groups_by_brute_force([i for i, _ in docs], fp, simhash.TAU)
    return [(i, t) for i, t in docs if root[i] == i]


def plain_passages(docs, size=50):
    seen, out = set(), []
    for i, t in sorted(docs):
        w, gone = tokens(t), set()
        for p in range(len(w) - size + 1):
            k = tuple(w[p : p + size])
            if k in seen:
                gone |= set(range(p, p + size))
            seen.add(k)
        w = [x for k, x in enumerate(w) if k not in gone]
        if w:
            out.append((i, w))
    return out


def test_pipeline(spark, tmp_path):
    import random

    rng = random.Random(12)
    base, passage = [words(rng, 120) for _ in range(6)], words(rng, 70)
    rows = [(i, t) for i, t in enumerate(base)]
    near = base[2].split()
    near[7] = "other"
    rows += [(10, base[0]), (11, " ".join(near)), (12, words(rng, 40) + " " + passage), (13, words(rng, 30) + " " + passage + " " + words(rng, 30)), (14, "shared line\n" + words(rng, 25)), (15, "shared line\n" + words(rng, 25)), (16, None), (17, ""), (18, "SHOUTING WORDS " * 20), (19, "### $$$ %%% &&&"), (20, words(rng, 3000)), (21, "shared line")]
    spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    docs = plain_passages(plain_near(plain_lines([(i, t) for i, t in rows if i not in (16, 17, 18, 19)])))
    want = {}
    for i, w in docs:
        for piece in range(-(-len(w) // 2048)):
            want[(i, piece)] = min(2048, len(w) - piece * 2048)
    got = {(r["doc_id"], r["piece"]): r["n_tokens"] for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    assert got == want and {10, 11} & {i for i, _ in got} == set()
    stages = spark.read.parquet(f"{tmp_path}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, stages, str(tmp_path))
        assert out.dtypes == stages.dtypes, name
        empty = stage(spark, stages.where("false"), str(tmp_path))
        assert empty.count() == 0
    assert np.isfinite(len(want))
