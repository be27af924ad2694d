"""Operators against brute force, on odd rows, and the pipeline end to end."""

import hashlib
import io
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from depviews.llm import crf, decontaminate, html, jaccard, licenses, linechunks, maxscore, mixing, pii, warc

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def documents(spark, texts):
    return spark.createDataFrame([(i, t, "en", f"src{i % 3}", len(t or "")) for i, t in enumerate(texts)], DOCS).withColumn("Text_", F.lit(1))


ODD = [None, "", " ", "word", "word", "a b c d e f g h", "a b c d e f g h", "\n\n", "x" * 20000, "1.1.1.1." * 3000, "é ü \U0001f600 ok a@b.co"]


def words(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def test_decontamination_against_brute_force(spark):
    random.seed(1)
    vocabulary = "a b c d é".split()
    items = [(i, " ".join(random.choices(vocabulary, k=random.choice([0, 1, 3, 9, 10, 14])))) for i in range(12)] + [(98, None), (99, ".."), (None, "a b c d a b c d a b"), (None, "d d d")]
    texts = [" ".join(random.choices(vocabulary, k=60)) for _ in range(30)] + [items[k][1].upper() + " z" for k in range(12)] + ODD
    docs, bench = documents(spark, texts), spark.createDataFrame(items, "item_id long, text string")
    for size in (32 << 20, 200):  # one slice and many
        got = {r.doc_id: (r.n_words, decontaminate.covered(list(zip(r.spans[::2], r.spans[1::2]))), set(r["items"])) for r in decontaminate.benchmark_hits(docs, bench, ["doc_id"], slice_bytes=size).collect()}
        for i, t in enumerate(texts):
            w, hit, found = words(t), set(), set()
            for item, p in items:
                p = words(p)
                n = min(10, len(p))
                pats = {tuple(p[j : j + n]) for j in range(len(p) - n + 1)} if n else set()
                for j in range(len(w) - n + 1 if n else 0):
                    if tuple(w[j : j + n]) in pats:
                        hit |= set(range(j, j + n))
                        found |= {str(item)} - {"None"}
            assert got[i] == (len(w), len(hit), found)


def near_copies():
    random.seed(4)
    out = []
    for g in range(25):
        base = [f"w{random.randrange(4000)}" for _ in range(random.choice([3, 12, 40, 150]))]
        for _ in range(random.choice([1, 2, 6, 15])):
            copy = list(base)
            for _ in range(random.randrange(0, 6)):
                copy[random.randrange(len(copy))] = f"w{random.randrange(4000)}"
            out.append(" ".join(copy))
    shared = " ".join(f"p{i}" for i in range(60))
    out += [shared + " " + " ".join(f"u{random.randrange(9999)}" for _ in range(k)) for k in range(4, 40, 2)]
    return out + ODD


def brute_components(texts, percent=75):
    sets = []
    for t in texts:
        w = [x for x in re.split(r"[\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) if x]
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    parent = list(range(len(sets)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(sets)):
        for j in range(i):
            o = len(sets[i] & sets[j])
            if o and 100 * o >= percent * (len(sets[i]) + len(sets[j]) - o):
                a, b = sorted((root(i), root(j)))
                parent[b] = a
    return {i: (len(s), root(i)) for i, s in enumerate(sets)}


@pytest.mark.parametrize("region_bytes", [24 << 20, 2000])
def test_jaccard_join_against_brute_force(spark, region_bytes):
    texts = near_copies()
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.linked_components(documents(spark, texts), region_bytes=region_bytes).collect()}
    assert got == brute_components(texts)


def test_region_recursion_finds_every_link():
    rng = np.random.default_rng(3)
    sets = []
    for _ in range(40):
        base = rng.choice(3000, 80, replace=False)
        for _ in range(rng.integers(1, 9)):
            s = base.copy()
            s[: rng.integers(0, 20)] = rng.choice(np.arange(3000, 4000), 1)
            sets.append(np.unique(s).astype(np.uint64))
    r = jaccard.Region(sets, [len(s) for s in sets])
    r.solve()
    for i, a in enumerate(sets):
        for j, b in enumerate(sets[:i]):
            o = len(np.intersect1d(a, b))
            if 100 * o >= 75 * (len(a) + len(b) - o):
                assert r.root(i) == r.root(j)


def test_empty_tables(spark):
    none = spark.createDataFrame([], DOCS)
    bench, labels = spark.createDataFrame([], "item_id long, text string"), spark.createDataFrame([], "doc_id long, quality int")
    assert jaccard.linked_components(none).count() == 0
    assert linechunks.deduplicated(none).count() == 0
    assert decontaminate.clean_documents(none, bench).count() == 0
    assert crf.good_documents(none, labels).count() == 0
    assert mixing.mix(none, ["doc_id"]).count() == 0
    assert licenses.scan(none).count() == 0
    assert pii.find(none, pii.train(none)).count() == 0
    assert html.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
    v = maxscore.integer_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>"), "vec_id", "embedding")
    assert maxscore.top_k(v, v).count() == 0


def test_pages_round_trip(spark, tmp_path):
    big = "<p>" + "é" * 200
    rows = [(5, "u5", big), (2, "u2", big), (9, None, big), (1, "u1", None), (3, "u3", ""), (4, "u4", "short"), (6, "u6", "short"), (7, "u7", "z" * 300000)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit("x"))
    archives = warc.write_archives(pages, f"file://{tmp_path}/w")
    got = {r.page_id: r for r in warc.read_archives(archives).collect()}
    assert len(got) == len(rows)
    for i, _, h in rows:
        payload = (h or "").encode()
        assert (got[i].payload_bytes, got[i].payload_digest) == (len(payload), hashlib.sha256(payload).hexdigest())
        assert (got[i].record_type, got[i].refers_to) == (("revisit", 2) if i in (5, 9) else ("response", None))
        assert got[i].payload is None if i in (5, 9) else bytes(got[i].payload) == payload


@pytest.mark.parametrize("wide", [False, True])
def test_zip_directory(wide):
    import zipfile

    f = io.BytesIO()
    z = warc.ZipWriter(f, wide)
    z.add("a.bin", b"123" + warc.END)
    z.add("dir/é.txt", b"")
    z.close()
    m = warc.ZipMembers(f, len(f.getvalue()))
    assert {n: m.read(*m.span(n)) for n in m.members} == {"a.bin": b"123" + warc.END, "dir/é.txt": b""}
    with zipfile.ZipFile(f) as other:
        assert other.testzip() is None and other.read("a.bin") == b"123" + warc.END
    g = io.BytesIO()
    with zipfile.ZipFile(g, "w", zipfile.ZIP_STORED) as other:
        other.writestr("x", b"hello")
        other.comment = b"note " + warc.END
    m = warc.ZipMembers(g, len(g.getvalue()))
    assert m.read(*m.span("x")) == b"hello"


def test_line_chunks(spark):
    random.seed(2)
    passage = [f"passage line {i} with words {random.random()}" for i in range(40)]
    own = lambda k: [f"own {k} {i} {random.random()}" for i in range(12)]
    texts = ["\n".join(own(k)[:4] + passage + own(k)[4:]) for k in range(6)] + ["\n".join(own(9)), "single", "single", None, "", "\n\n\n", "\n\n\n"]
    got = {r.doc_id: r for r in linechunks.deduplicated(documents(spark, texts)).collect()}
    assert got[0].text == texts[0]
    for k in range(1, 6):
        kept = got[k].text.split("\n")
        assert len([x for x in kept if x.startswith("passage")]) <= 12 and len([x for x in kept if x.startswith("own")]) == 12
        assert got[k].n_removed == 52 - len(kept)
    for k in range(6, len(texts)):
        assert got[k].text == texts[k] and got[k].n_removed == 0
    long = " ".join(f"word{i}" for i in range(50))
    got = {r.doc_id: r.text for r in linechunks.deduplicated(documents(spark, [f"a\n{long}\nb", f"c\nd\n{long}\ne", long[:-7]])).collect()}
    assert got == {0: f"a\n{long}\nb", 1: "c\nd\ne", 2: long[:-7]}


def test_every_passage_of_fifty_words_goes(spark):
    random.seed(5)
    line = lambda n: " ".join(f"w{random.randrange(9**9)}" for _ in range(n))
    shapes = [(27, 27), (18, 18, 18), (27,) * 4, (12,) * 5, (40, 0, 40, 5), (3, 60, 2), (50,), (1,) * 50]
    texts, planted = [], {}
    for g in range(80):
        passage = [line(n) for n in shapes[g % len(shapes)]]
        for _ in range(2):
            own = [line(random.choice([2, 9, 30])) for _ in range(random.randrange(1, 9))] + [f"x{len(texts)}"]
            at = random.randrange(len(own))
            planted[len(texts)] = (own, passage)
            texts.append("\n".join(own[:at] + passage + own[at:]))
    for r in linechunks.deduplicated(documents(spark, texts)).collect():
        own, passage = planted[r.doc_id]
        assert r.text == (texts[r.doc_id] if r.doc_id % 2 == 0 else "\n".join(own))


def test_passages_against_brute_force(spark):
    random.seed(6)
    vocabulary = [" ".join([c] * n) for c, n in zip("abcdefghij", (30, 20, 25, 51, 10, 45, 5, 49, 1, 0))]
    texts = ["\n".join(random.choices(vocabulary, k=random.randrange(1, 8))) for _ in range(60)]
    lines = [t.split("\n") for t in texts]
    kept = {r.doc_id: {i for s in r.removed_lines for i in range(s.first, s.end)} for r in linechunks.deduplicated(documents(spark, texts)).collect()}
    places = [(d, s) for d, p in enumerate(lines) for s in range(len(p))]
    for d, s in places:
        for o, q in places:
            if (o, q) >= (d, s):
                break
            n = 0
            while s + n < len(lines[d]) and q + n < len(lines[o]) and lines[d][s + n] == lines[o][q + n]:
                n += 1
            run = range(s, s + n)
            if sum(len(lines[d][i].split()) for i in run) >= 50:
                assert {i for i in run if lines[d][i].strip()} <= kept[d]
    left = {x for d, p in enumerate(lines) for i, x in enumerate(p) if i not in kept[d]}
    assert left >= {x for p in lines for x in p if x.strip()}


def test_exact_copies_lose_all_their_text(spark):
    random.seed(7)
    line = lambda n: " ".join(f"w{random.randrange(9**9)}" for _ in range(n))
    shapes = [(60, 3), (3, 60), (5, 60, 7, 60, 9), (4, 4, 4), (2, 3, 4, 5, 6), (1, 1), (20, 0, 20, 0), (0, 30, 30, 0)]
    groups = ["\n".join(line(n) for n in shapes[g % len(shapes)]) for g in range(40)]
    texts = [t for t in groups for _ in range(3)]
    got = {r.doc_id: r.text for r in linechunks.deduplicated(documents(spark, texts)).collect()}
    for i, t in enumerate(texts):
        assert got[i] == t if i % 3 == 0 else not got[i].strip()
    left = linechunks.deduplicated_documents(documents(spark, texts)).collect()
    assert {r.doc_id: r.text for r in left} == {3 * g: t for g, t in enumerate(groups)}


def test_mixing(spark):
    rows = [(i, " ".join(["w"] * (i % 7)), "en", None if i % 10 == 9 else f"s{min(i % 10, 4)}", 0) for i in range(400)] + [(1000, None, "en", "tiny", 0), (1001, "a", "en", "tiny", 0)]
    docs = spark.createDataFrame(rows, DOCS)
    got = mixing.mix(docs, ["doc_id", "source"]).collect()
    again = {r.doc_id: r.taken for r in mixing.mix(docs.repartition(3), ["doc_id", "source"]).collect()}
    assert {r.doc_id: r.taken for r in got} == again and len(got) == len(rows)
    sizes, taken, target = {}, {}, {}
    for r in got:
        sizes[r.source] = sizes.get(r.source, 0) + r.size
        taken[r.source] = taken.get(r.source, 0) + r.taken
        target[r.source] = r.target
        assert 0 <= r.taken <= 3 * r.size
    order = sorted((s for s in sizes if s is not None)) + [None]
    weight = {s: i % 3 + 1 for i, s in enumerate(order)}
    left, open_, want = sum(sizes.values()), set(order), {}
    while open_:
        share = {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
        over = [s for s in open_ if share[s] > 3 * sizes[s]]
        want |= {s: 3.0 * sizes[s] for s in over} if over else share
        left -= sum(3 * sizes[s] for s in over)
        open_ = open_ - set(over) if over else set()
    for s in order:
        assert target[s] == pytest.approx(want[s]) and abs(taken[s] - want[s]) <= 4


def test_quotient_ties_go_to_the_smaller_key(spark):
    votes = [("g", k, 3.0, 4) for k in (7, 3, 5)] + [("h", k, 0.0, 4) for k in (1, 2)] + [(None, 1, 2.0, 1), (None, 2, 2.0, 1)]
    got = {(r.g, r.k): r.won for r in mixing.apportion(spark.createDataFrame(votes, "g string, k int, v double, s long"), ["g"], "k", "v", "s").collect()}
    assert got == {("g", 3): 2, ("g", 5): 1, ("g", 7): 1, ("h", 1): 0, ("h", 2): 0, (None, 1): 1, (None, 2): 0}


def test_apportionment_by_highest_quotients(spark):
    random.seed(5)
    votes = [("g", i, random.choice([0, 1, 5, 40, 1000]) * random.random(), 57) for i in range(30)]
    got = {r.k: r.won for r in mixing.apportion(spark.createDataFrame(votes, "g string, k int, v double, s long"), ["g"], "k", "v", "s").collect()}
    quotients = sorted(((-v / (2 * j + 1), k) for _, k, v, _ in votes if v for j in range(57)))[:57]
    assert got == {k: sum(1 for _, x in quotients if x == k) for _, k, _, _ in votes}


def brute_top(rows, width, k):
    vectors = {i: np.pad(np.floor(64 * np.array(e, np.float32).astype(float)), (0, width - len(e))) for i, e in rows if e and None not in e and np.isfinite(e).all()}
    return {(q, r + 1): x for q in vectors if q % 20 == 0 for r, x in enumerate(sorted(((-int(vectors[q] @ c), i) for i, c in vectors.items() if i != q))[:k])}


@pytest.mark.parametrize("scale", [1.0, 5000.0])
def test_top_k(spark, scale):
    rng = np.random.default_rng(1)
    rows = [(i, [float(x) for x in (rng.normal(size=8) * scale).round(1)]) for i in range(150)] + [(200, None), (220, [1.0, None]), (240, [float("nan")] * 8), (260, [1.0, 2.0]), (280, [float("inf")] * 8)]
    rows += [(300 + i, rows[7][1]) for i in range(9)]  # ties
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("v", F.lit(1)).withColumn("id", F.lit(2))
    v = maxscore.integer_vectors(df, "vec_id", "embedding")
    got = maxscore.top_k(v.where("id % 20 = 0"), v, k=5, query_rows=3, shard_rows=40, unit_shards=2, unit_blocks=2).collect()
    assert {(r.query_id, r.rank): (-r.score, r.vec_id) for r in got} == brute_top(rows, 8, 5)


def test_thresholds_skip_postings():
    rng = np.random.default_rng(2)
    vectors = np.floor(64 * rng.normal(size=(6000, 64)) / 8)
    ids = np.arange(6000)
    shards = [maxscore.Shard(ids[a : a + 1500], vectors[a : a + 1500]) for a in range(0, 6000, 1500)]
    own, q = ids[:20], vectors[:20]
    found = {}
    for name, floor in (("none", np.full(20, -np.inf)), ("seeded", maxscore.floors(own, q, ids[:1500], vectors[:1500], 10))):
        found[name] = maxscore.unit_top([(own, q, floor)], shards, 10)
    for (query, hit, score), _ in found.values():
        for i in own:
            s = vectors @ vectors[i]
            s[i] = -np.inf
            order = np.lexsort((ids, -s))[:10]
            assert hit[query == i].tolist() == order.tolist() and score[query == i].tolist() == s[order].tolist()
    assert found["seeded"][1] < found["none"][1] < 1 and found["seeded"][1] < 0.8


def test_license_labels(spark):
    grant = licenses.TEMPLATES["mit-grant"]
    edited = grant.replace("a copy of this", "one copy of this").replace("in the Software", "in this nice Software")
    texts = ["x " * 50 + grant + " y" * 50, "start " + edited, "Licensed under CC BY-NC 4.0. and the MIT License mit license", "free of charge to any person", *ODD]
    got = {r.doc_id: r for r in licenses.scan(documents(spark, texts)).collect()}
    assert got[0].labels == "mit-grant" and got[0].score == 1.0
    assert "mit-grant" in got[1].labels and got[1].score < 1
    assert got[2].base_labels == "cc-by,mit" and got[2].n_base == 3 and (got[2].first_word, got[2].last_word) == (2, 11)
    assert got[3].labels == "" and got[3].first_word is None
    assert [got[4 + i].n_words for i in range(4)] == [0, 0, 0, 1]


def brute_licenses(text, share=0.75, stretch=1.5, drift=4):
    w, found, base = words(text), {}, []
    for p, label in licenses.PHRASES.items():
        p = p.split()
        base += [(i, label) for i in range(len(w) - len(p) + 1) if w[i : i + len(p)] == p]
    for name, t in licenses.TEMPLATES.items():
        t = words(t)
        votes = {}
        for i in range(len(w) - 2):
            for j in range(len(t) - 2):
                if w[i : i + 3] == t[j : j + 3]:
                    votes.setdefault(i - j, []).append(i)
        runs = []
        for d in sorted(votes):
            if runs and d - runs[-1][-1] <= drift:
                runs[-1].append(d)
            else:
                runs.append([d])
        for run in runs:
            a, b = min(min(votes[d]) for d in run), max(max(votes[d]) for d in run) + 2
            right = sum(any(a <= i + d < len(w) and w[i + d] == x for d in run) for i, x in enumerate(t)) / len(t)
            if right >= share and b - a + 1 <= len(t) * stretch:
                found[name] = max(right, found.get(name, 0))
    at = [i for i, _ in base]
    labels = {x for _, x in base}
    return (len(w), len(base), min(at, default=None), max(at, default=None), ",".join(sorted(labels)), ",".join(sorted(labels | set(found))), 1.0 if base else max(found.values(), default=0.0))


def test_licenses_against_brute_force(spark):
    random.seed(11)
    texts = list(ODD)
    for name, t in licenses.TEMPLATES.items():
        for _ in range(6):
            w = t.split()
            for _ in range(random.randrange(0, len(w) // 2 + 2)):
                at = random.randrange(len(w))
                w[at : at + 1] = random.choice([[], ["other"], [w[at], "more"], ["a", "b", "c", "d", "e"]])
            texts.append(" ".join(random.choices("the of license software and apache cc by".split(), k=random.randrange(30)) + w + random.choices(w or ["x"], k=random.randrange(20))))
    texts += [t + " " + t for t in licenses.TEMPLATES.values()] + [" ".join(licenses.TEMPLATES.values()) * 300]
    for r in licenses.scan(documents(spark, texts)).collect():
        if r.doc_id < len(texts) - 1:
            want = brute_licenses(texts[r.doc_id])
            assert tuple(r)[1:-1] == want[:-1] and r.score == pytest.approx(want[-1]), texts[r.doc_id]
        else:
            assert r.n_words > 60_000 and set(licenses.TEMPLATES) <= set(r.labels.split(",")) and r.score == 1


def test_an_archive_of_another_writer(spark, tmp_path):
    import gzip
    import json
    import zipfile

    def record(kind, name, block, more="", content="application/http; msgtype=response"):
        head = f"WARC/1.0\r\nWARC-Type: {kind}\r\nWARC-Record-ID: <{name}>\r\nWARC-Date: 2020-01-02T03:04:05Z\r\nWARC-Target-URI: http://a.example/{name}\r\nContent-Type: {content}\r\n{more}Content-Length: {len(block)}\r\n\r\n"
        return head.encode() + block + b"\r\n\r\n"

    rows = [record("response", "urn:uuid:1", b"HTTP/1.1 200 OK\r\nX: y\r\n\r\n<p>one", "WARC-Payload-Digest: sha1:ABC\r\n"), record("metadata", "urn:uuid:2", b"k: v", content="text/plain"), record("response", "urn:page:7", b"HTTP/1.1 200 OK\r\n\r\n<p>two\r\n\r\nmore")]
    packed, plain = [gzip.compress(rows[0]), gzip.compress(rows[1])], rows[2:]
    line = lambda at, data, name: f"example,a)/ 20200102030405 " + json.dumps({"url": "http://a.example/", "offset": at, "length": len(data), "filename": name})
    first = [line(0, packed[0], "x.warc.gz"), line(len(packed[0]), packed[1], "x.warc.gz")]
    path = tmp_path / "other.wacz"
    with zipfile.ZipFile(path, "w", zipfile.ZIP_STORED) as z:
        z.writestr("pages/pages.jsonl", "{}")
        z.writestr("archive/x.warc.gz", b"".join(packed))
        z.writestr("archive/y.warc", b"".join(plain))
        z.writestr("indexes/index.cdx.gz", gzip.compress("\n".join(["!meta 0 {}".replace("{}", "-"), *first]).encode()))
        z.writestr("indexes/more.cdxj", line(0, plain[0], "y.warc") + "\n")
    got = sorted(warc.read_archives(spark.createDataFrame([(str(path), 3)], "path string, records long")).collect(), key=lambda r: r.url)
    assert [(r.page_id, r.record_type, r.payload_bytes) for r in got] == [(7, "response", 14), (None, "response", 6), (None, "metadata", 4)]
    assert [None if r.payload is None else bytes(r.payload) for r in got] == [b"<p>two\r\n\r\nmore", b"<p>one", None]
    assert got[1].payload_digest == hashlib.sha256(b"<p>one").hexdigest()


def test_written_archives_hold_standard_parts(spark, tmp_path):
    import gzip
    import json
    import zipfile

    pages = spark.createDataFrame([(1, "https://www.b.example:8080/x y?q#f", "<p>" * 60), (2, None, "<p>" * 60), (3, "http://a.example", None)], "page_id long, url string, html string")
    for a in warc.write_archives(pages.coalesce(1), f"file://{tmp_path}/w", date="2020-01-31T00:00:00Z").collect():
        with zipfile.ZipFile(a.path.removeprefix("file://")) as z:
            data, lines = z.read("archive/data.warc.gz"), z.read("indexes/index.cdxj").decode().splitlines()
            said = {x["path"]: x for x in json.loads(z.read("datapackage.json"))["resources"]}
            assert said["archive/data.warc.gz"]["hash"] == "sha256:" + hashlib.sha256(data).hexdigest() and said["archive/data.warc.gz"]["bytes"] == len(data)
            assert lines == sorted(lines) and [x.split(" ")[0] for x in lines] == ["-", "example,a)/", "example,b:8080)/x%20y?q"]
            for x in lines:
                key, stamp, told = x.split(" ", 2)
                told = json.loads(told)
                plain = gzip.decompress(data[int(told["offset"]) :][: int(told["length"])])
                assert stamp == "20200131000000" and b"\r\nWARC-Date: 2020-01-31T00:00:00Z\r\n" in plain


CLASHES = ["score", "taken", "size", "target", "source_size", "n_removed", "n_lines", "removed_lines", "gone_id", "tag", "doc", "key", "first", "h", "spans", "items", "c0", "k0", "copy", "removed", "id", "rank"]


def test_pipeline_with_clashing_columns(spark):
    import corpus_pipeline
    from depviews.llm.common import table

    plain = table(spark, SF, "documents")
    docs = plain.select(*[F.lit(f"own {c}").alias(c) for c in CLASHES], "*")
    for _, stage in corpus_pipeline.STAGES:
        docs, plain = stage(spark, docs, SF).cache(), stage(spark, plain, SF).cache()
        assert {r.doc_id: r.text for r in docs.collect()} == {r.doc_id: r.text for r in plain.collect()}
    last = {"size", "source_size", "target", "taken"}
    row = docs.first()
    assert all(row[c] == f"own {c}" for c in CLASHES if c not in last) and {r.doc_id: r.taken for r in docs.collect()} == {r.doc_id: r.taken for r in plain.collect()}


def test_repeated_rows(spark):
    long, two = " ".join(f"w{i}" for i in range(60)), "some line of words\nand another"
    rows = [(5, long), (5, long), (5, two), (5, two), (3, two), (None, long), (None, long), (9, None), (9, None), (8, "one line"), (8, "one line")]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], DOCS)
    got = sorted((str(r.doc_id), r.text or "") for r in linechunks.deduplicated(docs).collect() if (r.text or "").strip())
    assert [x for x in got if x[1] != long] == [("3", two), ("8", "one line"), ("8", "one line")] and sum(t == long for _, t in got) == 1
    kept = sorted((str(r.doc_id), r.text or "") for r in jaccard.one_of_each(docs).collect())
    assert kept == sorted([("3", two), ("5", long), ("8", "one line"), ("9", ""), ("9", "")])


def test_very_long_texts_in_every_operator(spark):
    random.seed(12)
    one = " ".join(f"w{random.randrange(5000)}" for _ in range(150_000))
    lines = "\n".join(" ".join(f"v{random.randrange(900)}" for _ in range(random.randrange(1, 12))) for _ in range(12_000))
    texts = [one, one + " x", lines, lines, "b" * 1_000_000, "\n" * 20_000, *ODD]
    docs = documents(spark, texts)
    assert {r.doc_id: r.component_id for r in jaccard.linked_components(docs).collect()} == {i: {1: 0, 3: 2}.get(i, {i: c for i, (_, c) in brute_components(texts[6:]).items()}.get(i - 6, -6) + 6 if i >= 6 else i) for i in range(len(texts))}
    assert {r.doc_id: r.n_words for r in licenses.scan(docs).collect()} == {i: len(words(t)) for i, t in enumerate(texts)}
    left = {r.doc_id: r.text for r in linechunks.deduplicated(docs).collect()}
    assert left[3].strip() == "" and left[0] == one and left[5] == texts[5]
    bench = spark.createDataFrame([(1, " ".join(one.split()[70_000:70_040]))], "item_id long, text string")
    assert {r.doc_id: len(r.spans) // 2 for r in decontaminate.benchmark_hits(docs, bench, ["doc_id"]).collect() if r.spans} == {0: 31, 1: 31}
    model = crf.train(docs, spark.createDataFrame([(0, 1), (4, 0), (2, 1), (5, 0)], "doc_id long, quality int"))
    assert crf.scored(docs, model).count() == len(texts)
    taken = {r.doc_id: (r.size, r.taken) for r in mixing.mix(docs, ["doc_id"]).collect()}
    assert all(taken[i][0] == len((t or "").split()) and taken[i][1] <= 3 * taken[i][0] for i, t in enumerate(texts))


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body><nav><ul><li><a href="/x">Menu</a></li></ul></nav>
<div class="ad">Buy</div><article><h1>Head &amp; <i>line</i></h1><p><b>First
 par<br>agraph.<p>Second &eacute; <a href="#">link</a>.</p><div class="comments"><p>Reader</p></div><aside>Side</aside></article><footer>&copy; f</footer>"""


def test_main_text(spark):
    rows = [(1, "u", PAGE), (2, "u", None), (3, "u", ""), (4, "u", "<p>unclosed <b"), (5, "u", "<div id=menu><a>m</a></div><div><p>One.</p><p>Two.</p></div><form>f</form>"), (6, "u", "<" * 5000), (7, "u", "plain")]
    got = {r.page_id: r.text for r in html.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1] == "Head & line\n\nFirst par agraph.\n\nSecond é link."
    assert got[2] == got[3] == "" and got[5] == "One.\n\nTwo." and got[7] == "plain"


@pytest.mark.parametrize(
    "page, text",
    [
        ('<article><p>One.<p class="notice">Mark<p>Two.</p><p>Three.</p></article><p>Out</p>', "One.|Two.|Three."),
        ('<main><ul><li>One<li class="share">Mark<li>Two</ul><p>Three.</p></main>', "One|Two|Three."),
        ('<div><p>One.</p><div><p class="ad">Mark</div><p>Two.</p></div>', "One.|Two."),
        ('<div><section><span class="promo">Mark <b>more</section><p>Two.</p></div>', "Two."),
        ('<div class="content no-sidebar has-header"><h1>Head</h1><p>One.</p></div>', "Head|One."),
        ('<div class="site-footer">Mark</div><div id="cookie_banner">Mark</div><p>One.</p>', "One."),
        ('<div class="widget"><div><article><p>One.</p></article></div></div>', "One."),
        ('<article><p>One.</p><div class="comments"><article><p>Mark</p></article></div><p>Two.</p></article>', "One.|Two."),
        ('<table><tr><td class="menu">Mark<td><p>One.<tr><td>Two.</table><p>Three.', "One.|Two.|Three."),
        ("<head><title>Mark</title><p>One.</p><p>Two.", "One.|Two."),
        ('<p>One.</p><a href="x">Linked line</a><p>Two.</p>', "One.|Linked line|Two."),
        ("<nav>Mark<div>Mark</div></nav></div></p><p>One.", "One."),
        ('<main><p>One.</p><div class="ad"><div>Mark</div>Mark</div><p>Two.</p></main>', "One.|Two."),
    ],
)
def test_furniture_ends_where_it_should(page, text):
    assert html.main_text(page).split("\n\n") == text.split("|")


def test_deep_pages_take_linear_time():
    page = "<div>" * 20000 + "<ul><li>x" * 5000 + "<li></li>" * 20000 + "</ul></div>" * 5000 + "<p>end</p>"
    assert html.main_text(page).endswith("end")


def test_crf_marginals_sum_over_paths():
    rng = np.random.default_rng(2)
    unary, trans, counts = rng.normal(size=7), rng.normal(size=(2, 2)), np.array([4, 1, 2])
    log_z, good, pairs = crf.marginals(unary, trans, counts)
    at, seen = 0, np.zeros((2, 2))
    for d, n in enumerate(counts):
        z, g, p = 0.0, np.zeros(n), np.zeros((2, 2))
        for path in np.ndindex(*[2] * n):
            w = np.exp(sum(unary[at + i] * y for i, y in enumerate(path)) + sum(trans[a, b] for a, b in zip(path, path[1:])))
            z += w
            g += w * np.array(path)
            for a, b in zip(path, path[1:]):
                p[a, b] += w
        assert log_z[d] == pytest.approx(np.log(z)) and good[at : at + n] == pytest.approx(g / z)
        seen, at = seen + p / z, at + n
    assert pairs == pytest.approx(seen)


def test_classifier_on_held_out(spark):
    from depviews.llm.common import table

    sf = "/root/testdata/sf0.01"
    got = crf.op6(spark, sf).join(table(spark, sf, "labels"), "doc_id").where("held_out").select("score", "quality").collect()
    good, bad = [r.score for r in got if r.quality], [r.score for r in got if not r.quality]
    assert np.mean([(g > b) + 0.5 * (g == b) for g in good for b in bad]) > 0.97
    odd = crf.scored(documents(spark, ODD), crf.train(table(spark, sf, "documents"), table(spark, sf, "labels"))).collect()
    assert len(odd) == len(ODD) and all(0 <= r.score <= 1 for r in odd)


def test_pipeline_stages_keep_their_contract(spark):
    import corpus_pipeline
    from depviews.llm.common import table

    docs = table(spark, SF, "documents")
    names = docs.columns
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        before = docs.count()
        docs = stage(spark, docs, SF).cache()
        assert docs.columns[: len(names)] == names and docs.count() <= before
    assert {r.doc_id: r.taken for r in corpus_pipeline.run(spark, SF).collect()} == {r.doc_id: r.taken for r in docs.collect()}
    n = {r.doc_id: (r.text, r.n_chars) for r in docs.collect()}
    assert all(c == len(t) for t, c in n.values())
