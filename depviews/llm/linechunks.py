"""Line deduplication by content-defined chunks and passages of lines.

Pieces of a text are compared over the whole corpus. Some are chunks: a hash
that rolls over the last `span` line hashes chooses their boundaries, so a
repeated part is cut at the same lines wherever it stands. A chunk has at least
`least` lines, and a line of 50 words or more is one by itself. Chunks alone miss most passages of few lines,
as a passage rarely holds both boundaries of one. So the others are the shortest
runs of lines with 50 words or more, one from each line on and one up to each
line: any run of equal lines with 50 words in two places is the union of the
runs inside it, and is found whole. A text of `least` lines or more is a piece as
well, so that exact copies lose all their words, while a text of one line under 50 words stays. Of pieces that occur more than once the
first by doc_id and line stays; the lines of the others are removed with their
line feeds. Every line's first place in the corpus stays, as an earlier copy of
a piece holds an earlier copy of each of its lines.

Lines end at line feeds. Null and empty texts have no pieces and stay as they
are; pieces of blank lines alone stay. Repeated rows are deduplicated against
each other: rows with one doc_id are told apart by their text's hash, and of
rows that repeat both one is judged like any other, and the rest are copies of it. No rows give no rows.

Every piece is known by the SHA-256 of its bytes: 32 bytes a piece, however long
it is, are compared over the corpus. Counts and first places are summed before the shuffle;
digests with many copies are looked up by broadcast, the others by an equi-join.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depviews.llm.common import hashed, private, public, slices, staged, table, utf8, with_value

SPAN, DIVISOR, LEAST, LONG = 2, 3, 2, 50
#: An odd factor of the rolling hash.
MIX = 0x9E3779B97F4A7C15


def _cut(lines, h, span, divisor, least):
    """(first line, end line) of each chunk of a text."""
    import numpy as np

    roll, mix = h.copy(), np.uint64(MIX)
    for k in range(1, span):
        roll[k:] = roll[k:] * mix + h[:-k]
    roll ^= roll >> np.uint64(32)
    marks = (roll % np.uint64(divisor) == 0).tolist()
    out, start, n = [], 0, len(lines)
    for i, (line, mark) in enumerate(zip(lines, marks)):
        if is_long(line):
            if i > start:
                out.append((start, i))
            out.append((i, i + 1))
            start = i + 1
        elif mark and i + 1 - start >= least or i + 1 == n:
            out.append((start, i + 1))
            start = i + 1
    return out


def is_long(line: bytes, words: int = LONG) -> bool:
    """Whether a line is a passage by itself."""
    return len(line) >= 2 * words - 1 and len(line.split()) >= words


def passages(words, bounds, least: int = LONG):
    """First and end lines of the shortest runs of `least` words from and up to each line that has words.

    words: of each line of several texts; bounds: where each text begins, and the end of the last.
    """
    import numpy as np

    n = len(words)
    total = np.zeros(n + 1, np.int64)
    np.cumsum(words, out=total[1:])
    own = np.flatnonzero(words)
    text = np.searchsorted(bounds, own, "right")
    end = np.searchsorted(total, total[own] + least, "left")
    start = np.searchsorted(total, total[own + 1] - least, "right") - 1
    on, upto = end <= bounds[text], start >= bounds[text - 1]
    return np.concatenate([own[on], start[upto]]), np.concatenate([end[on], own[upto] + 1])


def pieces(texts: list[list[bytes]]):
    """Text, first line and end line of all that may be removed, without repeats, in order."""
    import numpy as np

    lines = [x for p in texts for x in p]
    h, words = hashed(lines), np.array([len(x.split()) for x in lines], np.int64)
    bounds = np.concatenate([[0], np.cumsum([len(p) for p in texts])]).astype(np.int64)
    cuts = [(at + s, at + e) for p, at in zip(texts, bounds.tolist()) if p for s, e in _cut(p, h[at : at + len(p)], SPAN, DIVISOR, LEAST) if e - s >= LEAST or is_long(p[s])]
    cuts += [(at, at + len(p)) for p, at in zip(texts, bounds.tolist()) if len(p) >= LEAST]
    first, end = passages(words, bounds)
    more = np.array(cuts, np.int64).reshape(-1, 2)
    first, end = np.concatenate([first, more[:, 0]]), np.concatenate([end, more[:, 1]])
    total = np.concatenate([[0], np.cumsum(words)])
    held = total[end] > total[first]  # not of blank lines alone
    both = np.unique(first[held] << 31 | end[held])
    first, end = both >> 31, both & 0x7FFFFFFF
    text = np.searchsorted(bounds, first, "right") - 1
    return text, first - bounds[text], end - bounds[text]


def _walk(batches):
    """Yields (batch, lines of its texts, their pieces)."""
    for batch in batches:
        for b in slices(batch, "text"):
            lines = [t.split(b"\n") if t else [] for t in utf8(b, "text")]
            yield b, lines, pieces(lines)


def _digests(batches):
    """SHA-256 and place of every piece; pieces that a text repeats in itself come once for each place."""
    import hashlib

    import pyarrow as pa

    for b, lines, (text, first, end) in _walk(batches):
        digest = [hashlib.sha256(b"\n".join(lines[i][s:e])).digest() for i, s, e in zip(text.tolist(), first.tolist(), end.tolist())]
        columns = [b.column("doc_id").take(pa.array(text)), b.column("tag").take(pa.array(text)), pa.array(first, pa.int32()), pa.array(end, pa.int32()), pa.array(digest, pa.binary())]
        yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "tag", "first", "end", "digest"])


def repeated_pieces(docs: DataFrame) -> DataFrame:
    """doc_id, tag, removed: first and end line of the pieces to take out of each document. Expects doc_id, tag and text."""
    found = staged(docs.mapInArrow(_digests, "doc_id long, tag long, first int, end int, digest binary"), "pieces")
    where = F.struct("doc_id", "tag", "first")
    groups = found.groupBy("digest").agg(F.count(F.lit(1)).alias("n"), F.min(where).alias("kept")).where("n > 1").select("digest", "kept")
    again = with_value(found, staged(groups, "repeated"), "digest").where(F.col("kept").isNotNull() & ~where.eqNullSafe(F.col("kept")))
    return again.groupBy("doc_id", "tag").agg(F.collect_set(F.struct("first", "end")).alias("removed"))


def _runs(spans) -> list[tuple[int, int]]:
    """The spans' union as runs of lines."""
    out: list[tuple[int, int]] = []
    for s, e in sorted(spans):
        if out and s <= out[-1][1]:
            out[-1] = (out[-1][0], max(e, out[-1][1]))
        else:
            out.append((s, e))
    return out


def _rewrite(batches):
    import pyarrow as pa

    for batch in batches:
        for b in slices(batch, "text"):
            texts, was, gone, runs = [], [], [], []
            for data, present, removed, copy in zip(utf8(b, "text"), b.column("text").is_valid().to_pylist(), b.column("removed").to_pylist(), b.column("copy").to_pylist()):
                lines = data.split(b"\n") if data else []
                whole = copy and data.strip() and (len(lines) >= LEAST or is_long(data))
                cut = [(0, len(lines))] if whole else _runs((x["first"], x["end"]) for x in removed or ())
                kept, at = [], 0
                for s, e in cut:
                    kept += lines[at:s]
                    at = e
                texts.append((b"\n".join(kept + lines[at:]) if cut else data) if present else None)
                was.append(len(lines))
                gone.append(sum(e - s for s, e in cut))
                runs.append([{"first": s, "end": e} for s, e in cut])
            fixed = [b.column(c) for c in b.schema.names if c not in ("text", "removed", "copy")]
            names = [c for c in b.schema.names if c not in ("text", "removed", "copy")]
            yield pa.RecordBatch.from_arrays(
                [*fixed, pa.array(texts, pa.binary()).cast(pa.string()), pa.array(was, pa.int64()), pa.array(gone, pa.int64()), pa.array(runs, pa.list_(pa.struct([("first", pa.int32()), ("end", pa.int32())])))],
                names=[*names, "text", "n_lines", "n_removed", "removed_lines"],
            )


def copies(own: DataFrame) -> DataFrame:
    """Rows with `copy`: whether a row with its doc and tag came before."""
    again = own.groupBy(F.col("doc").alias("d"), F.col("tag").alias("t")).agg(F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    again = staged(again, "repeated-rows")
    if not again.limit(1).count():
        return own.withColumn("copy", F.lit(False))
    same = F.col("doc").eqNullSafe(F.col("d")) & (F.col("tag") == F.col("t"))
    rows = staged(own.join(again, same, "left_semi").withColumn("row", F.monotonically_increasing_id()), "repeated-rows")
    first = rows.groupBy("doc", "tag").agg(F.min("row").alias("row")).select("row").withColumn("one", F.lit(True))
    rows = rows.join(first, "row", "left").withColumn("copy", F.col("one").isNull()).drop("row", "one")
    return own.join(again, same, "left_anti").withColumn("copy", F.lit(False)).unionByName(rows)


def _deduplicated(docs: DataFrame) -> tuple[DataFrame, str]:
    """Private columns with text (under its private name), n_lines, n_removed and removed_lines."""
    own, (doc_id, text) = private(docs, "doc_id", "text")
    own = own.withColumnRenamed(text, "text").withColumn("doc", F.col(doc_id).cast("long")).withColumn("tag", F.xxhash64("text"))
    removed = repeated_pieces(own.select(F.col("doc").alias("doc_id"), "tag", "text"))
    removed = removed.select(F.col("doc_id").alias("r_doc"), F.col("tag").alias("r_tag"), "removed")
    out = copies(own).join(removed, F.col("doc").eqNullSafe(F.col("r_doc")) & (F.col("tag") == F.col("r_tag")), "left").drop("doc", "tag", "r_doc", "r_tag")
    kinds = dict(own.dtypes)
    fixed = [c for c in own.columns if c not in ("text", "doc", "tag")]
    schema = ", ".join([*(f"{c} {kinds[c]}" for c in fixed), "text string, n_lines long, n_removed long, removed_lines array<struct<first:int,end:int>>"])
    return out.select(*fixed, "text", "removed", "copy").mapInArrow(_rewrite, schema).withColumnRenamed("text", text), text


def deduplicated(docs: DataFrame) -> DataFrame:
    """The documents' columns, with text shortened, and n_lines, n_removed and removed_lines (first line, end); own columns of these names give way."""
    return public(_deduplicated(docs)[0], docs.columns, "n_lines", "n_removed", "removed_lines")


def op7(spark, sf_dir: str) -> DataFrame:
    """Every document with its text without globally repeated chunks and passages of lines."""
    return deduplicated(table(spark, sf_dir, "documents").select("doc_id", "text"))


def deduplicated_documents(docs: DataFrame) -> DataFrame:
    """The documents with their own columns; those of which only white space is left go, n_chars follows the text."""
    out, text = _deduplicated(docs)
    out = out.where((F.col("n_removed") == 0) | F.col(text).rlike(r"\S"))
    if "n_chars" in docs.columns:
        n = f"c{docs.columns.index('n_chars')}"
        out = out.withColumn(n, F.when(F.col("n_removed") > 0, F.length(text).cast(docs.schema["n_chars"].dataType)).otherwise(F.col(n)))
    return public(out, docs.columns)
