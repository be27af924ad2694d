"""Personal data found by boosted trees over candidate spans.

Base spans come from strict patterns and checks. Loose generators propose
candidates in the text outside base spans: the same kinds in other forms
(other separators, spelt-out signs, no leading plus), and secrets (long mixed
tokens). Candidates of different kinds may overlap. Each gets features of its
format and its context; gradient-boosted trees score it; a kind's candidates
at or over that kind's calibrated threshold are added.

The trees learn from the corpus. Positive: base spans rewritten into loose
forms, in their own context, as the generators find them again, and secrets that
stand behind a word such as `token`, with and without that word. Negative: all
candidates outside base spans, and strict matches that fail their check, rewritten
in the same way. Neither: card numbers that pass their check but stand in a longer run of
digits (two side by side), and addresses with `@` or signs spelt out in brackets. For each kind the
`sample_docs` documents with the smallest hash of doc_id among all that hold
it are used, as many others, and at most `sample_rows` candidates of each
kind and label. Two thirds of them by document fit the trees, one third the logistic calibration
and the thresholds: the least score at which the kind's precision there is at
least `precision`. A kind without positives in the corpus is never added.
train() returns precision and recall of each kind on that third.

Everything on documents is DataFrame functions; fitting is plain arithmetic on
the bounded sample. Null and empty texts have no spans. Positions are code
points, ends exclusive. Time is linear in the text however many spans it has.
Repeated rows are treated one by one. redacted() takes runs of the noncharacters
U+FDD0 to U+FDD3 for base spans.
"""

from __future__ import annotations

import zlib

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from depviews.llm.common import staged, table

BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "secret")
#: Strict patterns, written so that no position is tried twice (possessive, anchored at runs).
STRICT = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
LOOSE = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+ ?(?:@|\[at\]|\(at\)| at ) ?[A-Za-z0-9-]{1,64}+(?: ?(?:\.|\[dot\]|\(dot\)| dot ) ?[A-Za-z0-9-]{2,64}+){1,5}",
    "ip": r"(?<![0-9.])[0-9]{1,3}(?:(?: ?\. ?|\[\.\]|\(dot\)| dot )[0-9]{1,3}){3}(?![0-9])",
    "card": r"(?<![0-9])[0-9](?:[ ._/-]{0,2}[0-9]){12,18}(?![0-9])",
    "phone": r"(?<![0-9A-Za-z])(?:\+|00)?[0-9(][0-9 ()./-]{7,22}[0-9](?![0-9A-Za-z])",
    "secret": r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z+/_-]*+[0-9])(?=[0-9+/_-]*+[A-Za-z])[A-Za-z0-9+/_-]{20,200}+={0,2}",
}
#: What a text must contain before a pattern is tried.
HINT = {"email": r"@|\[at\]|\(at\)| dot ", "ip": r"[0-9]\.[0-9]|[0-9] ?\. ?[0-9]|\[\.\]|[0-9](?:\(| )dot", "card": "[0-9]", "phone": "[0-9]", "secret": "[A-Za-z0-9+/_-]{20}"}
#: Texts that may hold a kind, for the sample.
LIKELY = {"email": STRICT["email"], "ip": r"[0-9]\.[0-9]++\.[0-9]++\.[0-9]", "card": r"[0-9](?:[ -]?[0-9]){13}", "phone": r"\+[0-9][\x20().0-9-]{8,}[0-9]", "secret": LOOSE["secret"]}
#: What stands before a secret that is named.
NAMED = r"(?i)(?:token|secret|passw|pwd|api.?key|credential|auth)[a-z_-]*[\"\x27]?\s{0,2}[:=]{1,2}\s{0,2}[\"\x27]?$"
#: Loose forms of a base span: pattern and replacement pairs, one after the other.
REWRITES = {
    "email": [[("@", " [at] ")], [("@", "(at)"), (r"\.", "(dot)")], [("@", " [at] "), (r"\.", " [dot] ")], [("@", " at "), (r"\.([A-Za-z0-9-]+)$", " dot $1")], [("@", " @ ")]],
    "ip": [[(r"\.", "[.]")], [(r"\.", " . ")], [(r"\.", "(dot)")]],
    "card": [[("[ -]", ""), (r"([0-9]{4})(?=[0-9])", "$1.")], [("[ -]", ""), (r"([0-9]{4})(?=[0-9])", "$1/")], [("[ -]", ""), (r"([0-9]{4})(?=[0-9])", "$1  ")], [("[ -]", ""), (r"([0-9]{4})(?=[0-9])", "$1_")]],
    "phone": [[(r"^\+", "00")], [(r"^\+", "")], [(r"^\+", ""), ("[ ()-]+", ".")], [("[ ()-]+", "/")]],
}
SPAN = "array<struct<start:int,kind:int,end:int,match:string>>"
NEAR = "array<struct<start:int,kind:int,end:int,match:string,left:string,next:string>>"
AROUND, CHUNK, BLOCK = 24, 64, 4096


# Expressions are SQL text: a plan of some hundred functions is one call to the JVM.


def raw(pattern: str) -> str:
    """A regular expression as a SQL literal."""
    if "'" in pattern:
        raise ValueError("write \\x27 for a quote")
    return f"r'{pattern}'"


def let(name: str, value: str, body: str) -> str:
    """The body with the value computed once under a name, also inside of lambdas."""
    return f"get(transform(array({value}), {name} -> {body}), 0)"


def running(values: str, op: str) -> str:
    """What op (of a.at and x) makes of 0 and all values before each, in steps of CHUNK so that no long array is copied for each element."""
    part = f"slice(v, c * {CHUNK} + 1, least({CHUNK}, size(v) - c * {CHUNK}))"
    inner = f"aggregate({part}, named_struct('at', acc.at, 'out', cast(array() as array<int>)), (a, x) -> named_struct('at', {op}, 'out', concat(a.out, array(a.at))))"
    chunk = let("r", inner, "named_struct('at', r.at, 'out', concat(acc.out, array(r.out)))")
    chunks = f"sequence(0, cast(floor((size(v) - 1) / {CHUNK}) as int))"
    every = f"aggregate({chunks}, named_struct('at', 0, 'out', cast(array() as array<array<int>>)), (acc, c) -> {chunk}, acc -> flatten(acc.out))"
    return let("v", values, f"CASE WHEN size(v) > 0 THEN {every} ELSE cast(array() as array<int>) END")


def _pieces(text: str, pattern: str) -> str:
    """All matches (found) and what stands between them (rest, one more)."""
    return f"named_struct('found', regexp_extract_all({text}, {raw(pattern)}, 0), 'rest', split({text}, {raw(pattern)}, -1))"


def _spans(text: str, pattern: str, kind: int, hint: str, near: bool = False) -> str:
    """All matches with their places, and with the text around them if near."""
    around = f", 'left', right(get(p.rest, i), {AROUND}), 'next', left(get(p.rest, i + 1), 1)" if near else ""
    one = let("s", "get(at, i) + length(get(p.rest, i))", f"named_struct('start', s, 'kind', {kind}, 'end', s + length(f), 'match', f{around})")
    lengths = "transform(p.found, (f, i) -> length(f) + length(get(p.rest, i)))"
    walked = let("at", running(lengths, "a.at + x"), f"transform(p.found, (f, i) -> {one})")
    return f"CASE WHEN {hint} THEN {let('p', _pieces(text, pattern), walked)} ELSE cast(array() as {NEAR if near else SPAN}) END"


def _digits(match: str) -> str:
    return f"regexp_replace({match}, '[^0-9]', '')"


def _valid(kind: str, match: str) -> str:
    if kind == "ip":
        part = "(?:0*[0-9]{1,2}|0*1[0-9]{2}|0*2[0-4][0-9]|0*25[0-5])"
        return f"rlike({match}, {raw(rf'^{part}[.]{part}[.]{part}[.]{part}$')})"
    if kind == "card":
        return let("d", _digits(match), "CASE WHEN length(d) BETWEEN 14 AND 19 THEN luhn_check(d) ELSE false END")
    if kind == "phone":
        return f"length({_digits(match)}) BETWEEN 10 AND 15"
    return "true"


def _masked(text: str) -> str:
    """The text with base spans made noncharacters, kind after kind."""
    for i, kind in enumerate(BASE):
        span = let("g", "get(p.found, j)", f"CASE WHEN {_valid(kind, 'g')} THEN repeat('{chr(0xFDD0 + i)}', length(g)) ELSE g END")
        joined = f"array_join(transform(p.rest, (r, j) -> concat(r, coalesce({span}, ''))), '')"
        text = let("t", text, f"CASE WHEN size(base_{kind}) > 0 THEN {let('p', _pieces('t', STRICT[kind]), joined)} ELSE t END")
    return text


def with_spans(docs: DataFrame) -> DataFrame:
    """Adds base spans, the text without them and candidates to doc_id and text."""
    out = docs.select(F.col("doc_id"), F.expr("coalesce(cast(text as string), '') as text"))
    out = out.selectExpr("*", *[f"rlike(text, {raw(HINT[k])}) as hint_{k}" for k in KINDS])
    out = out.selectExpr("*", *[f"filter({_spans('text', STRICT[k], i, f'hint_{k}')}, s -> {_valid(k, 's.match')}) as base_{k}" for i, k in enumerate(BASE)])
    out = out.selectExpr("*", f"array_sort(concat({', '.join(f'base_{k}' for k in BASE)})) as base")
    out = out.selectExpr("*", f"CASE WHEN size(base) > 0 THEN {_masked('text')} ELSE text END as masked")
    loose = ", ".join(_spans("masked", LOOSE[k], i, f"hint_{k}", True) for i, k in enumerate(KINDS))
    return out.selectExpr("*", f"concat({loose}) as loose").drop(*[f"hint_{k}" for k in KINDS])


#: Words before a span that speak for a kind.
CONTEXT = {"mail": r"(?i)e-?mail|contact|write|mailto", "phone": r"(?i)phone|tel|call|fax|mobil|cell", "card": r"(?i)card|visa|credit|payment|account|iban", "host": r"(?i)\bip\b|host|server|address|login", "number": r"(?i)version|section|page|chapter|order|serial|isbn|no\.|nr\.", "secret": r"(?i)token|secret|passw|pwd|key|credential|auth", "sign": r"[:=]\s?[\"\x27]?$"}


SPELT, TAIL = r"\(|\[| at | dot ", r"[.t] ?\)?\]? ?[A-Za-z]{2,}$"


def _features(c: str) -> str:
    match, digits = f"{c}.match", _digits(f"{c}.match")
    count = lambda pattern: f"length(regexp_replace({match}, {raw(f'[^{pattern}]')}, ''))"
    flag = lambda x: f"cast(coalesce({x}, false) as int)"
    out = {f"is_{k}": flag(f"{c}.kind = {i}") for i, k in enumerate(KINDS)}
    words = f"split({match}, '[^0-9A-Za-z]+', -1)"
    plain = f"regexp_replace(regexp_replace({match}, {raw('[^0-9.dot]')}, ''), 'dot', '.')"
    out |= {
        "length": f"length({match})",
        "digits": f"length({digits})",
        "letters": count("A-Za-z"),
        "dots": count("."),
        "hyphens": count(r"\-"),
        "brackets": count("()"),
        "spaces": count(" "),
        "groups": f"size({words})",
        "longest": f"array_max(transform({words}, w -> length(w)))",
        "luhn": flag(let("d", digits, "CASE WHEN length(d) BETWEEN 14 AND 19 THEN luhn_check(d) ELSE false END")),
        "bytes": flag(_valid("ip", plain)),
        "spelt": flag(f"rlike({match}, {raw(SPELT)})"),
        "name": flag(f"rlike({match}, {raw(TAIL)})"),
        "glued": flag(f"rlike({c}.left, '[0-9A-Za-z]$')"),
        "next": flag(f"rlike({c}.next, '[0-9A-Za-z]')"),
    }
    out |= {f"near_{k}": flag(f"rlike({c}.left, {raw(p)})") for k, p in CONTEXT.items()}
    return "named_struct(" + ", ".join(f"'{k}', cast({v} as double)" for k, v in out.items()) + ")"


FEATURES = (*(f"is_{k}" for k in KINDS), "length", "digits", "letters", "dots", "hyphens", "brackets", "spaces", "groups", "longest", "luhn", "bytes", "spelt", "name", "glued", "next", *(f"near_{k}" for k in CONTEXT))


def _grow(x, g, h, rows, depth, least=8):
    """A regression tree on gradients: nested (feature, cut, left, right) or a leaf's step."""
    leaf = float(g[rows].sum() / (h[rows].sum() + 1.0))
    if not depth or len(rows) < 2 * least:
        return leaf
    base, best = g[rows].sum() ** 2 / (h[rows].sum() + 1.0), (1e-6, None)
    for f in range(x.shape[1]):
        v = x[rows, f]
        values = np.unique(v)
        for cut in np.unique(np.quantile(values, np.linspace(0, 1, 10)[1:-1], method="lower")) if len(values) > 1 else ():
            left = v <= cut
            n = left.sum()
            if n < least or len(rows) - n < least:
                continue
            a, b = rows[left], rows[~left]
            gain = g[a].sum() ** 2 / (h[a].sum() + 1.0) + g[b].sum() ** 2 / (h[b].sum() + 1.0) - base
            if gain > best[0] + 1e-9:
                best = (gain, (f, float(cut), a, b))
    if best[1] is None:
        return leaf
    f, cut, a, b = best[1]
    return (f, cut, _grow(x, g, h, a, depth - 1, least), _grow(x, g, h, b, depth - 1, least))


def _value(tree, x):
    if not isinstance(tree, tuple):
        return np.full(len(x), tree)
    f, cut, left, right = tree
    return np.where(x[:, f] <= cut, _value(left, x), _value(right, x))


def boost(x, y, rounds: int = 30, depth: int = 3, rate: float = 0.3) -> tuple[float, list]:
    """Start and trees (rate included) of gradient boosting with logistic loss."""
    p = np.clip(y.mean(), 1e-3, 1 - 1e-3)
    start = float(np.log(p / (1 - p)))
    margin, trees = np.full(len(y), start), []
    for _ in range(rounds):
        q = 1 / (1 + np.exp(-margin))
        tree = _scaled(_grow(x, y - q, q * (1 - q), np.arange(len(y)), depth), rate)
        margin = margin + _value(tree, x)
        trees.append(tree)
    return start, trees


def _scaled(tree, rate):
    return (tree[0], tree[1], _scaled(tree[2], rate), _scaled(tree[3], rate)) if isinstance(tree, tuple) else tree * rate


def thresholds(score, y, kind, precision: float) -> list[float]:
    """Per kind the least score from which on precision holds; 2 (never reached) if it holds nowhere."""
    out = []
    for k in range(len(KINDS)):
        rows = np.flatnonzero(kind == k)
        order = rows[np.argsort(-score[rows], kind="stable")]
        hits = np.cumsum(y[order]) / np.arange(1, len(order) + 1)
        last = np.append(np.diff(score[order]) != 0, True) if len(order) else np.zeros(0, bool)  # ties stand or fall together
        ok = np.flatnonzero((hits >= precision) & last)
        out.append(float(score[order][ok[-1]]) if len(ok) else 2.0)
    return out


def sampled(docs: DataFrame, sample_docs: int) -> DataFrame:
    """The ids of the documents to learn from: for each kind those of least hash that may hold it, and as many of any."""
    text = F.col("text").cast("string")
    kinds = F.array_compact(F.array(F.lit("any"), *[F.when(text.rlike(HINT[k]) & text.rlike(p), F.lit(k)) for k, p in LIKELY.items()]))
    rows = docs.where("doc_id is not null").select("doc_id", F.explode(kinds).alias("holds"))
    place = F.row_number().over(Window.partitionBy("holds").orderBy(F.xxhash64("doc_id", F.lit(11)), "doc_id"))
    return rows.withColumn("place", place).where(F.col("place") <= sample_docs).select("doc_id").distinct()


#: Signs that only someone who spells out an address writes.
EXPLICIT = r"[@\[(]"


def _rewritten(form: list, match: str) -> str:
    for pattern, put in form:
        match = f"regexp_replace({match}, {raw(pattern)}, {raw(put)})"
    return match


def examples(docs: DataFrame, sample_docs: int = 1000) -> DataFrame:
    """doc_id, start, label and features of candidates, rewritten base spans among them."""
    some = with_spans(docs.join(F.broadcast(sampled(docs, sample_docs)), "doc_id", "left_semi"))
    near = [_spans("text", STRICT[k], i, f"rlike(text, {raw(LIKELY[k])})", True) + f" as near_{k}" for i, k in enumerate(BASE)]
    some = staged(some.selectExpr("doc_id", "loose", *near), "sample")
    found = some.selectExpr("doc_id", "explode(loose) as c").where(f"not (c.kind < 2 and rlike(c.match, {raw(EXPLICIT)}))").selectExpr("*", f"c.kind = {len(BASE)} and rlike(c.left, {raw(NAMED)}) as named")
    bare = f"named_struct('start', c.start, 'kind', c.kind, 'end', c.`end`, 'match', c.match, 'left', regexp_replace(c.left, {raw(NAMED)}, ''), 'next', c.next)"
    out = found.selectExpr("doc_id", "cast(named as double) as label", f"explode(CASE WHEN named THEN array(c, {bare}) ELSE array(c) END) as c")
    for i, kind in enumerate(BASE):
        forms = ", ".join(_rewritten(form, "s.match") for form in REWRITES[kind])
        mini = some.selectExpr("doc_id", f"explode(near_{kind}) as s").selectExpr("doc_id", "s", f"explode(array({forms})) as form")
        mini = mini.selectExpr("*", "concat(s.left, form, s.next) as mini").selectExpr("*", f"explode({_spans('mini', LOOSE[kind], i, 'true', True)}) as c")
        hit = "c.start < length(s.left) + length(form) and c.`end` > length(s.left)"
        out = out.union(mini.where(hit).selectExpr("doc_id", f"cast({_valid(kind, 's.match')} as double) as label", "named_struct('start', s.start, 'kind', c.kind, 'end', c.`end`, 'match', c.match, 'left', c.left, 'next', c.next) as c"))
    return out.selectExpr("doc_id", "c.start as start", "label", f"{_features('c')} as x").select("doc_id", "start", "label", "x.*").where("label = 1 or is_card = 0 or luhn = 0")


def train(docs: DataFrame, sample_docs: int = 1000, sample_rows: int = 4000, precision: float = 0.99) -> dict | None:
    """Trees, calibration, thresholds and what they reach on the held-out third; None where a class is missing."""
    rows = examples(docs, sample_docs)
    by = Window.partitionBy("label", *[f"is_{k}" for k in KINDS]).orderBy(F.xxhash64("doc_id", F.lit(11)), "doc_id", "start", *FEATURES)
    got = rows.withColumn("place", F.row_number().over(by)).where(F.col("place") <= sample_rows).drop("place").collect()
    got.sort(key=lambda r: (r.doc_id, r.start, r.label, *(r[f] for f in FEATURES)))
    x, y = np.array([[r[f] for f in FEATURES] for r in got]), np.array([r.label for r in got])
    hold = np.array([zlib.crc32(str(r.doc_id).encode()) % 3 == 0 for r in got], bool)
    if not len(got) or len(set(y[~hold])) < 2 or len(set(y[hold])) < 2:
        return None
    start, trees = boost(x[~hold], y[~hold])
    margin = start + sum(_value(t, x[hold]) for t in trees)
    a = np.array([1.0, 0.0])
    z = np.column_stack([margin, np.ones(len(margin))])
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(z @ a, -30, 30)))
        a = a + np.clip(np.linalg.solve((z.T * (p * (1 - p) + 1e-6)) @ z + 0.01 * np.eye(2), z.T @ (y[hold] - p) - 0.01 * (a - [1, 0])), -1, 1)
    slope, offset = max(0.05, float(a[0])), float(a[1])
    score = 1 / (1 + np.exp(-np.clip(slope * margin + offset, -30, 30)))
    kind = x[hold][:, : len(KINDS)].argmax(axis=1)
    least = thresholds(score, y[hold], kind, precision)
    report = {}
    for i, name in enumerate(KINDS):
        mine, said = kind == i, score >= least[i]
        hits = int((mine & said & (y[hold] == 1)).sum())
        report[name] = {"candidates": int(mine.sum()), "positives": int((mine & (y[hold] == 1)).sum()), "added": int((mine & said).sum()), "right": hits}
    return {"start": start, "trees": trees, "curve": (slope, offset), "thresholds": least, "report": report}


def _tree_sql(tree, x: str) -> str:
    if not isinstance(tree, tuple):
        return f"{float(tree)!r}D"
    f, cut, left, right = tree
    return f"CASE WHEN {x}.{FEATURES[f]} <= {float(cut)!r}D THEN {_tree_sql(left, x)} ELSE {_tree_sql(right, x)} END"


def _score(model: dict, x: str) -> str:
    margin = " + ".join([f"{model['start']!r}D", *(f"({_tree_sql(t, x)})" for t in model["trees"])])
    slope, offset = model["curve"]
    return f"1 / (1 + exp(-(({margin}) * {slope!r}D + {offset!r}D)))"


def find(docs: DataFrame, model: dict | None) -> DataFrame:
    """doc_id, text, base and added spans (start, kind, end, match)."""
    out = with_spans(docs)
    if model is None:
        return out.withColumn("added", F.array().cast(SPAN)).drop("loose", "masked")
    limit = "array(" + ", ".join(f"{t!r}D" for t in model["thresholds"]) + ")"
    good = let("x", _features("c"), f"{_score(model, 'x')} >= get({limit}, c.kind)")
    added = f"array_sort(transform(filter(loose, c -> {good}), c -> named_struct('start', c.start, 'kind', c.kind, 'end', c.`end`, 'match', c.match)))"
    return out.withColumn("added", F.expr(f"CASE WHEN size(loose) > 0 THEN {added} ELSE cast(array() as {SPAN}) END")).drop("loose", "masked")


NAMES = "array(" + ", ".join(f"'{k}'" for k in KINDS) + ")"


def _text_of(spans: str) -> str:
    return f"array_join(transform({spans}, s -> concat_ws(':', get({NAMES}, s.kind), cast(s.start as string), cast(s.`end` as string))), ',')"


def redacted(docs: DataFrame, model: dict | None) -> DataFrame:
    """doc_id and text with every span replaced by its kind in angle brackets; of overlapping ones the first names them all."""

    def cut(a: str, b: str) -> str:
        """Code points a to b of the text, from its blocks."""
        first, last = f"cast({a} div {BLOCK} as int)", f"cast({b} div {BLOCK} as int)"
        one = f"substr(get(p.blocks, {first}), {a} % {BLOCK} + 1, {b} - {a})"
        more = f"concat(substr(get(p.blocks, {first}), {a} % {BLOCK} + 1), array_join(slice(p.blocks, {first} + 2, {last} - {first} - 1), ''), coalesce(substr(get(p.blocks, {last}), 1, {b} % {BLOCK}), ''))"
        return f"CASE WHEN {a} >= {b} THEN '' WHEN {first} = {last} THEN {one} ELSE {more} END"

    found = find(docs, model).selectExpr("doc_id", "text", "array_sort(concat(base, added)) as spans")
    put = let("at", "get(ends, i)", f"CASE WHEN s.start >= at THEN concat({cut('at', 's.start')}, '<', get({NAMES}, s.kind), '>') ELSE '' END")
    last = let("at", "array_max(transform(p.spans, s -> s.`end`))", cut("at", "p.n"))
    done = let("ends", running("transform(p.spans, s -> s.`end`)", "greatest(a.at, x)"), f"concat(array_join(transform(p.spans, (s, i) -> {put}), ''), {last})")
    blocks = f"regexp_extract_all(text, {raw(f'(?s).{{1,{BLOCK}}}')}, 0)"
    text = let("p", f"named_struct('spans', spans, 'blocks', {blocks}, 'n', length(text))", done)
    return found.selectExpr("doc_id", f"CASE WHEN size(spans) > 0 THEN {text} ELSE text END as text")


def op1(spark, sf_dir: str) -> DataFrame:
    """Counts of base spans, the hash of their list, and the list of all spans of every document."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    out = find(docs, train(docs))
    return out.select(
        "doc_id",
        *[F.size(f"base_{k}").cast("long").alias(f"n_{k}") for k in BASE],
        F.expr(f"sha2(cast({_text_of('base')} as binary), 256) as base_sha256"),
        F.expr(f"{_text_of('array_sort(concat(base, added))')} as spans"),
        F.size("added").cast("long").alias("n_added"),
        (F.size("base") + F.size("added")).cast("long").alias("n_spans"),
    )
