"""The quality classifier's query against a discriminant worked out with full covariance matrices, and odd rows."""

import random
import zlib

import numpy as np

from graphletlab.llm import quality_classifier as qc
from graphletlab.llm import queries as op_queries


def _tables(spark, path, docs, labels):
    spark.createDataFrame(docs, "doc_id bigint, text string, score string, predicted int").write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    return str(path)


def _held(i):
    return i is not None and zlib.crc32(str(i).encode()) % 4 == 2


def test_query_equals_a_plain_discriminant(spark, tmp_path):
    draw = random.Random(5)
    good = lambda: " ".join(draw.choice(["the", "river", "runs", "slowly,", "Past", "old", "houses.", "and", "7"]) + "abc"[: draw.randint(0, 3)] for _ in range(draw.randint(30, 90)))
    poor = lambda: " ".join(draw.choice(["BUY", "now!!", "$$$", "click", "x" * draw.randint(1, 30), "99"]) for _ in range(draw.randint(5, 60)))
    docs, labels = [], []
    for i in range(500):
        y = i % 3 > 0
        docs.append((i, good() if y != (draw.random() < 0.1) else poor(), "clash", 9))
        if i % 5:
            labels.append((i, int(y), 0))
    docs += [(900, None, "clash", 9), (901, "", "clash", 9), (None, "no id", "clash", 9), (902, "w " * 200_000, "clash", 9), (3, docs[3][1], "clash", 9)]
    labels += [(None, 1, 0), (7, None, 0), (902, 2, 0)]
    got = op_queries.op9_quality_classifier(spark, _tables(spark, tmp_path, docs, labels)).collect()
    assert len(got) == len(docs) and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7) and r["held_out"] == _held(r["doc_id"]) for r in got)
    y_of = {i: y for i, y, _ in labels if i is not None and y in (0, 1)}
    rows = [(qc.statistics((t or "").encode()), y_of[i]) for i, t, *_ in docs if i in y_of and not _held(i)]  # the repeated row counts twice
    x, y = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
    parts = [x[y == c] for c in (0, 1)]
    within = sum((p - p.mean(0)).T @ (p - p.mean(0)) for p in parts) / (len(x) - 2)
    shrunk = (1 - qc.TOWARDS_SPHERE) * within + qc.TOWARDS_SPHERE * np.diag(np.maximum(np.diag(within), 1e-6))

    def density(v, c):
        s = (1 - qc.TOWARDS_POOLED) * np.cov(parts[c].T) + qc.TOWARDS_POOLED * shrunk + 1e-9 * np.eye(x.shape[1])
        e = v - parts[c].mean(0)
        return np.log(len(parts[c]) / len(x)) - 0.5 * (np.linalg.slogdet(s)[1] + np.einsum("ij,jk,ik->i", e, np.linalg.inv(s), e))

    def difference(v):
        z = density(v, 1) - density(v, 0)
        return np.sign(z) * np.log1p(np.abs(z))

    texts = {}
    for i, t, *_ in docs:
        texts.setdefault(i, t)
    inner = [r for r in got if 1e-6 < r["score"] < 1 - 1e-6]
    z = difference(np.array([qc.statistics((texts[r["doc_id"]] or "").encode()) for r in inner]))
    logit = np.array([np.log(r["score"] / (1 - r["score"])) for r in inner])
    slope, shift = np.polyfit(z, logit, 1)
    assert np.abs(slope * z + shift - logit).max() < 1e-5  # one line through all
    binned = np.round(difference(x), 1)
    p = 1 / (1 + np.exp(-(slope * binned + shift)))
    assert abs((binned * (y - p)).sum() - (slope - 1)) < 0.05 * len(x) ** 0.5 and abs((y - p).sum() - shift) < 0.05 * len(x) ** 0.5  # the likelihood's top, up to rounding
    assert np.mean([(r["score"] > 0.5) == (r["doc_id"] % 3 > 0) for r in got if r["doc_id"] is not None and r["doc_id"] < 500 and _held(r["doc_id"])]) > 0.85


def test_tables_without_rows_or_with_one_label(spark, tmp_path):
    assert op_queries.op9_quality_classifier(spark, _tables(spark, tmp_path / "none", [], [])).count() == 0
    one = op_queries.op9_quality_classifier(spark, _tables(spark, tmp_path / "one", [(1, "a b", "x", 1), (2, None, "x", 1)], [(1, 1, 0)])).collect()
    assert [r["score"] for r in one] == [1.0, 1.0]
