"""Benchmark decontamination by Wu-Manber multi-pattern search over words.

Patterns are runs of `window` consecutive benchmark words (a shorter item is
one pattern). Patterns of one length form a matcher: a table of shifts keyed by
two-word blocks skips positions where no pattern can end, a bucket keyed by the
last block selects the patterns that can, and comparing the words confirms.

Null or empty documents have no words and are clean; null items and items without
words give no pattern; windows of items without an id are hits that name no item; repeated
rows are judged one by one. The patterns travel with the tasks in slices of at most `slice_bytes`
benchmark text; a larger benchmark is searched slice after slice within the
same scan, so what is shipped at once is bounded.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depviews.llm.common import alnum_words, private, public, slices, table, utf8

WINDOW = 10


class Matcher:
    """Wu-Manber search for patterns that all have m words."""

    def __init__(self, patterns: dict[tuple, set[str]]):
        self.m = len(next(iter(patterns)))
        self.b = min(2, self.m)
        self.far = self.m - self.b + 1
        self.shift: dict[bytes, int] = {}
        self.bucket: dict[bytes, dict[tuple, set[str]]] = {}
        for words, items in patterns.items():
            for end in range(self.b, self.m + 1):
                block = b" ".join(words[end - self.b : end])
                self.shift[block] = min(self.shift.get(block, self.far), self.m - end)
            self.bucket.setdefault(b" ".join(words[self.m - self.b :]), {})[words] = items

    def find(self, words: list[bytes], spans: list[tuple[int, int]], items: set[str]) -> None:
        shift, far, m, two, n = self.shift.get, self.far, self.m, self.b == 2, len(words)
        at = m - 1
        while at < n:
            block = words[at - 1] + b" " + words[at] if two else words[at]
            skip = shift(block, far)
            if skip:
                at += skip
                continue
            found = self.bucket[block].get(tuple(words[at - m + 1 : at + 1]))
            if found:
                spans.append((at - m + 1, at + 1))
                items |= found
            at += 1


def matchers(items: list[tuple[str | None, str]], window: int) -> list[Matcher]:
    by_length: dict[int, dict[tuple, set[str]]] = {}
    for item, text in items:
        words = alnum_words(text.encode())
        n = min(window, len(words))
        for i in range(len(words) - n + 1 if n else 0):
            by_length.setdefault(n, {}).setdefault(tuple(words[i : i + n]), set()).add(item)
    return [Matcher(p) for _, p in sorted(by_length.items())]


def covered(spans: list[tuple[int, int]]) -> int:
    total, end = 0, 0
    for a, b in sorted(spans):
        total += max(0, b - max(a, end))
        end = max(end, b)
    return total


def _searcher(parts: list[tuple[str | None, str]], window: int, fixed: list[str]):
    def search(batches):
        import pyarrow as pa

        tables = matchers(parts, window)
        for batch in batches:
            for piece in slices(batch, "text"):
                n_words, spans_out, items_out = [], [], []
                for data, was, had in zip(utf8(piece, "text"), piece.column("spans").to_pylist(), piece.column("items").to_pylist()):
                    words = alnum_words(data)
                    spans, items = list(zip(was[::2], was[1::2])), set(had)
                    for t in tables:
                        t.find(words, spans, items)
                    n_words.append(len(words))
                    spans_out.append([x for s in spans for x in s])
                    items_out.append(sorted(items - {None}))
                yield pa.RecordBatch.from_arrays(
                    [*(piece.column(c) for c in fixed), pa.array(n_words, pa.int64()), pa.array(spans_out, pa.list_(pa.int32())), pa.array(items_out, pa.list_(pa.string()))],
                    names=[*fixed, "n_words", "spans", "items"],
                )

    return search


def benchmark_hits(docs: DataFrame, benchmark: DataFrame, keep: list[str], window: int = WINDOW, slice_bytes: int = 4 << 20) -> DataFrame:
    """The kept columns of every document with n_words, spans (flat start, end pairs of words) and items."""
    bench = benchmark.select(F.col("item_id").cast("string").alias("item_id"), F.col("text").cast("string").alias("text")).dropna(subset="text")
    total = bench.agg(F.sum(F.octet_length("text") + 64)).first()[0] or 0
    n = int(total // slice_bytes) + 1
    fixed = list(dict.fromkeys([*keep, "text"]))
    out = docs.select(*fixed).withColumns({"n_words": F.lit(0).cast("long"), "spans": F.array().cast("array<int>"), "items": F.array().cast("array<string>")})
    for k in range(n):
        part = bench if n == 1 else bench.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k)
        to = fixed if k < n - 1 else keep
        rows = [(r.item_id, r.text) for r in part.collect()]
        out = out.mapInArrow(_searcher(rows, window, to), out.select(*to, "n_words", "spans", "items").schema)
    return out


def op9(spark, sf_dir: str) -> DataFrame:
    """Per document: words, words inside benchmark windows, items found; null texts have no words."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    hits = benchmark_hits(docs, table(spark, sf_dir, "benchmark"), ["doc_id"])
    schema = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"
    return hits.mapInArrow(_digest, schema)


def _digest(batches):
    import pyarrow as pa

    for b in batches:
        n_hit = [covered(list(zip(s[::2], s[1::2]))) for s in b.column("spans").to_pylist()]
        items = b.column("items").to_pylist()
        sha = [hashlib.sha256(",".join(sorted(x)).encode()).hexdigest() for x in items]
        yield pa.RecordBatch.from_arrays(
            [b.column("doc_id"), b.column("n_words"), pa.array(n_hit, pa.int64()), pa.array([len(x) for x in items], pa.int64()), pa.array(sha), pa.array([x > 0 for x in n_hit])],
            names=["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"],
        )


def clean_documents(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents without any benchmark window, with the columns they came with."""
    own, (text,) = private(docs, "text")
    own = own.withColumnRenamed(text, "text")
    hits = benchmark_hits(own, benchmark, own.columns)
    return public(hits.where(F.size("spans") == 0).withColumnRenamed("text", text), docs.columns)
