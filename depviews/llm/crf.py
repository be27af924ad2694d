"""Document quality from a linear-chain conditional random field over lines.

Every line is good or bad. A line's features are shares of byte classes, its
word shape and repetition, and the same of the lines before and after it. The
field is fitted on documents with a quality label, every line carrying its
document's label. Forward-backward gives each line's marginal; the mean
weighted by line length, put through a logistic calibration fitted on the same
rows, is the document's score.

Null and empty texts are one empty line and get a score. Repeated rows are
scored one by one. Fitting uses at most `most` labelled documents (those with
the smallest hash of doc_id) with at most `most_lines` lines together, and none with over a
hundredth of those; conflicting labels count as the lower one. With
fewer than two classes the score is the share of label 1 (1 without labels).
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depviews.llm.common import private, public, slices, staged, table, utf8

MOST = 3000
#: Byte classes: other, lower-case letter, upper-case letter, digit, space, sentence mark, pipe, symbol, non-ASCII.
_CLASS = np.zeros(256, np.uint8)
for _i, _bytes in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t\r", b".,;:'\"()-?!", b"|", b"#$%&*<>=+_~^@/\\{}[]`"), 1):
    _CLASS[list(_bytes)] = _i
_CLASS[128:] = 8
OWN = 12


def line_features(texts: list[bytes]):
    """Features of all lines of all texts, their lengths in bytes plus one, and lines per text."""
    counts = np.array([t.count(b"\n") + 1 for t in texts])
    joined = b"\n".join(texts) + b"\n"
    data = np.frombuffer(joined, np.uint8)
    ends = np.flatnonzero(data == 10)
    starts = np.concatenate([[0], ends[:-1] + 1])
    length = (ends - starts).astype(float)
    kind = _CLASS[data]
    line = np.repeat(np.arange(len(ends)), ends - starts + 1)
    by = np.bincount(line * 9 + kind, minlength=9 * len(ends)).reshape(-1, 9).astype(float)
    by[:, 0] -= 1  # the line feed
    size = np.maximum(1.0, length)
    letters = np.maximum(1.0, by[:, 1] + by[:, 2] + by[:, 8])
    repeat, words = np.empty(len(ends)), np.empty(len(ends))
    for i, x in enumerate(joined.split(b"\n")[:-1]):
        w = x.split()
        words[i] = len(w)
        repeat[i] = 1 - len(set(w)) / len(w) if w else 0.0
    per = np.maximum(1.0, words)
    own = np.column_stack(
        [
            np.ones(len(ends)),
            by[:, 7] / size,
            np.minimum(1, by[:, 6] / per),
            by[:, 2] / letters,
            by[:, 3] / size,
            by[:, 5] / size,
            repeat,
            np.log1p(length) / 8,
            np.minimum(4, length / per / 8),
            words == 0,
            np.minimum(1, by[:, 7] / per / 3),
            repeat * (words > 8),
        ]
    )
    ids = np.repeat(np.arange(len(texts)), counts)
    same = ids[1:] == ids[:-1]
    before, after = np.zeros_like(own), np.zeros_like(own)
    before[1:][same], after[:-1][same] = own[:-1][same], own[1:][same]
    return np.hstack([own, before, after]).astype(np.float32), length + 1, counts


def _order(counts):
    """Row numbers by position in the document: at[t] = (documents, rows) that have a line t."""
    first = np.concatenate([[0], np.cumsum(counts)[:-1]])
    by = np.argsort(-counts, kind="stable")
    sizes = counts[by]
    return [(by[:n], first[by[:n]] + t) for t in range(int(counts.max(initial=0))) for n in [int(np.searchsorted(-sizes, -t, side="left"))]]


def marginals(unary, trans, counts):
    """log Z of each document, P(good) of each line, and expected transitions. unary: score of good; bad scores 0."""
    pot = np.column_stack([np.zeros(len(unary)), unary])
    steps = _order(counts)
    fwd, bwd = np.zeros_like(pot), np.zeros_like(pot)
    if not steps:
        return np.zeros(0), np.zeros(0), np.zeros((2, 2))
    lse = np.logaddexp
    for t, (_, rows) in enumerate(steps):
        if not t:
            fwd[rows] = pot[rows]
        else:
            p = fwd[rows - 1]
            fwd[rows] = pot[rows] + np.column_stack([lse(p[:, 0] + trans[0, y], p[:, 1] + trans[1, y]) for y in (0, 1)])
    pairs = np.zeros((2, 2))
    last = np.cumsum(counts) - 1
    log_z = lse(fwd[last, 0], fwd[last, 1])
    for t in range(len(steps) - 1, 0, -1):
        docs, rows = steps[t]
        nxt = pot[rows] + bwd[rows]
        bwd[rows - 1] = np.column_stack([lse(nxt[:, 0] + trans[y, 0], nxt[:, 1] + trans[y, 1]) for y in (0, 1)])
        for a in (0, 1):
            for b in (0, 1):
                pairs[a, b] += np.exp(fwd[rows - 1, a] + trans[a, b] + nxt[:, b] - log_z[docs]).sum()
    good = np.exp(fwd[:, 1] + bwd[:, 1] - np.repeat(log_z, counts))
    return log_z, good, pairs


def fit(x, counts, label, rounds: int = 150, ridge: float = 1e-3) -> dict:
    """Gradient ascent (Adam) on the mean log likelihood a line; label: 0 or 1 a document."""
    label = np.asarray(label, float)
    y = np.repeat(label, counts)
    n = max(1, len(y))
    w, trans = np.zeros(x.shape[1]), np.zeros((2, 2))
    x = x.astype(float)
    seen = np.zeros((2, 2))
    seen[0, 0], seen[1, 1] = ((counts - 1) * (label == 0)).sum(), ((counts - 1) * (label == 1)).sum()
    theta = np.concatenate([w, trans.ravel()])
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    for i in range(1, rounds + 1):
        w, trans = theta[:-4], theta[-4:].reshape(2, 2)
        _, good, pairs = marginals(x @ w, trans, counts)
        grad = np.concatenate([x.T @ (y - good), (seen - pairs).ravel()]) / n - ridge * theta
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        theta = theta + 0.15 * (m / (1 - 0.9**i)) / (np.sqrt(v / (1 - 0.999**i)) + 1e-8)
    return {"w": theta[:-4], "trans": theta[-4:].reshape(2, 2)}


def document_means(x, lengths, counts, model):
    """Length-weighted mean marginal of each document, as a bounded logit."""
    _, good, _ = marginals(x.astype(float) @ model["w"], model["trans"], counts)
    ids = np.repeat(np.arange(len(counts)), counts)
    mean = np.bincount(ids, good * lengths, len(counts)) / np.maximum(1e-9, np.bincount(ids, lengths, len(counts)))
    mean = np.clip(mean, 1e-6, 1 - 1e-6)
    return np.log(mean / (1 - mean))


def calibrate(logit, label) -> tuple[float, float]:
    """Slope and offset of a logistic curve by Newton's method, with a little ridge."""
    a = np.array([1.0, 0.0])
    z = np.column_stack([logit, np.ones(len(logit))])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(z @ a, -30, 30)))
        h = (z * (p * (1 - p))[:, None]).T @ z + 0.01 * np.eye(2)
        step = np.linalg.solve(h, z.T @ (np.asarray(label) - p) - 0.01 * (a - [1.0, 0.0]))
        a = a + np.clip(step, -2, 2)
    return max(0.01, float(a[0])), float(a[1])


def _featurize(batches):
    import pyarrow as pa

    for batch in batches:
        for b in slices(batch, "text"):
            x, length, counts = line_features(utf8(b, "text"))
            cuts = np.concatenate([[0], np.cumsum(counts)])
            parts = [(x[i:j].tobytes(), length[i:j].tobytes()) for i, j in zip(cuts, cuts[1:])]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("quality"), pa.array([p[0] for p in parts], pa.binary()), pa.array([p[1] for p in parts], pa.binary())], names=["doc_id", "quality", "x", "length"])


def train(docs: DataFrame, labels: DataFrame, most: int = MOST, most_lines: int = 200_000) -> dict:
    """Fits on at most `most` labelled documents outside the held-out fifth, of at most `most_lines` lines together and a hundredth of that each."""
    given = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality")).where(F.col("quality").isin(0, 1) & ~held_out("doc_id"))
    given = given.groupBy("doc_id").agg(F.min("quality").alias("quality")).orderBy(F.xxhash64("doc_id", F.lit(3)), "doc_id").limit(most)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(given), "doc_id")
    n = F.coalesce(F.length("text") - F.length(F.replace("text", F.lit("\n"), F.lit(""))), F.lit(0)) + 1
    rows = staged(rows.withColumn("n", n).where(F.col("n") <= most_lines // 100), "labelled")
    room, chosen = most_lines, []
    for r in rows.select("doc_id", "n").distinct().orderBy(F.xxhash64("doc_id", F.lit(3)), "doc_id", "n").limit(most).collect():
        if r.n <= room:
            room -= r.n
            chosen.append(r.doc_id)
    rows = rows.where(F.col("doc_id").isin(chosen)).select("doc_id", "text", "quality").orderBy(F.xxhash64("doc_id", F.lit(3)), "doc_id", "text").limit(most)
    got = sorted(rows.mapInArrow(_featurize, "doc_id long, quality int, x binary, length binary").collect(), key=lambda r: (r.doc_id, bytes(r.x)))
    label = np.array([r.quality for r in got], float)
    if len(set(label)) < 2:
        return {"constant": float(label.mean()) if len(label) else 1.0}
    x = np.frombuffer(b"".join(bytes(r.x) for r in got), np.float32).reshape(-1, 3 * OWN)
    length = np.frombuffer(b"".join(bytes(r.length) for r in got))
    counts = np.array([len(r.length) // 8 for r in got])
    model = fit(x, counts, label)
    model["curve"] = calibrate(document_means(x, length, counts, model), label)
    return model


def held_out(column: str):
    return F.crc32(F.col(column).cast("string").cast("binary")) % 5 == 0


def _scorer(model: dict, fixed: list[str]):
    def score(batches):
        import pyarrow as pa

        for batch in batches:
            for b in slices(batch, "text"):
                texts = utf8(b, "text")
                if "constant" in model:
                    p = np.full(len(texts), model["constant"])
                else:
                    slope, offset = model["curve"]
                    p = 1 / (1 + np.exp(-np.clip(slope * document_means(*line_features(texts), model) + offset, -30, 30)))
                yield pa.RecordBatch.from_arrays([*(b.column(c) for c in fixed), pa.array(p)], names=[*fixed, "score"])

    return score


def _scored(docs: DataFrame, model: dict) -> DataFrame:
    own, (text,) = private(docs, "text")
    own = own.withColumnRenamed(text, "text")
    return own.mapInArrow(_scorer(model, own.columns), own.withColumn("score", F.lit(0.0)).schema).withColumnRenamed("text", text)


def scored(docs: DataFrame, model: dict) -> DataFrame:
    """The documents with a score from 0 to 1; an own column `score` gives way."""
    return public(_scored(docs, model), docs.columns, "score")


def op6(spark, sf_dir: str) -> DataFrame:
    """Every document's score, whether it is held out, and the prediction at 0.3."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = train(docs, table(spark, sf_dir, "labels"))
    out = docs.mapInArrow(_scorer(model, ["doc_id"]), "doc_id long, score double")
    return out.select("doc_id", F.coalesce(held_out("doc_id"), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def good_documents(docs: DataFrame, labels: DataFrame, least: float = 0.3) -> DataFrame:
    """The documents that the classifier does not reject, with their own columns."""
    return public(_scored(docs, train(docs, labels)).where(F.col("score") >= least), docs.columns)
