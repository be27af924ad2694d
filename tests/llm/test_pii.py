"""op1: base spans against the plain patterns, what the trees add, redaction, and long texts."""

import hashlib
import random
import re
import time

from pyspark.sql import functions as F

from depviews.llm import pii
from depviews.llm.common import table

SF = "/root/testdata/sf0.01"
ODD = [None, "", " ", "word", "word", "\n\n", "x" * 20000, "1.1.1.1." * 3000, "é ü \U0001f600 ok a@b.co"]


def documents(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("spans", F.lit(1))


STRICT = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(d):
    return sum(int(c) if i % 2 == 0 else int(c) * 2 % 10 + int(c) // 5 for i, c in enumerate(reversed(d))) % 10 == 0


VALID = {"email": lambda m, d: True, "ip": lambda m, d: all(int(x) <= 255 for x in m.split(".")), "card": lambda m, d: 14 <= len(d) <= 19 and luhn(d), "phone": lambda m, d: 10 <= len(d) <= 15}


def brute(text):
    return sorted((m.start(), i, m.end()) for i, (k, p) in enumerate(STRICT.items()) for m in re.finditer(p, text or "") if VALID[k](m[0], re.sub("[^0-9]", "", m[0])))


def test_base_spans_against_patterns(spark):
    random.seed(8)
    alphabet = "a1@.- +()4\U0001f600é\n"
    texts = ["".join(random.choices(alphabet, k=300)) for _ in range(120)] + ["a@b.com_x@c.org 1.2.3.4.5.6.7.8 4111 1111 1111 1111 +1 (017) 555-7713", *ODD]
    for r in pii.find(documents(spark, texts), None).collect():
        want = brute(texts[r.doc_id])
        assert [(s.start, s.kind, s.end) for s in r.base] == want


def test_the_query_against_patterns(spark):
    texts = {r.doc_id: r.text for r in table(spark, SF, "documents").collect()}
    added = 0
    for r in pii.op1(spark, SF).collect():
        want = brute(texts[r.doc_id])
        said = [f"{pii.KINDS[k]}:{s}:{e}" for s, k, e in want]
        assert r.base_sha256 == hashlib.sha256(",".join(said).encode()).hexdigest()
        assert [r[f"n_{k}"] for k in pii.BASE] == [sum(k == i for _, k, _ in want) for i in range(4)]
        every = r.spans.split(",") if r.spans else []
        assert len(every) == r.n_spans == len(said) + r.n_added and set(said) <= set(every)
        assert every == sorted(every, key=lambda x: (int(x.split(":")[1]), pii.KINDS.index(x.split(":")[0]), int(x.split(":")[2])))
        added += r.n_added
    assert added > 0


def test_trees_on_held_out_rewritten_spans(spark):
    model = pii.train(table(spark, SF, "documents"))
    for kind, r in model["report"].items():
        assert r["positives"] >= 4 and r["right"] >= 0.9 * r["positives"], kind
        assert r["right"] >= 0.99 * r["added"]


def test_additions_and_redaction(spark):
    random.seed(9)
    texts = []
    for i in range(300):
        body = "".join(random.choices("0123456789", k=15))
        card = next(body + c for c in "0123456789" if luhn(body + c))
        other = card[:-1] + str((int(card[-1]) + 5) % 10)
        key = "".join(random.choices("0123456789abcdef", k=40))
        texts.append([f"some text {card} and more", f"some text {other} and more", f"write to joe{i}@host{i % 7}.example.org now", f"host 10.1.{i % 200}.7 is up, version 1.2", f'the token = "{key}" is set', f"call +1 (212) 555-{1000 + i} or read section {i}.2"][i % 6])
    plain = len(texts)
    texts += ["some text 4111.1111.1111.1111 and more", "some text 4111.1111.1111.1112 and more", "write to ann [at] host3 [dot] example [dot] org now", "host 10[.]1[.]9[.]7 is up", 'the secret: "9f" and call 001 212 555 1234 or so', "a@b.co, 1.2.3.4. 4111 1111 1111 1111; +1 (212) 555-0000!"]
    docs = documents(spark, texts)
    model = pii.train(docs)
    found = {r.doc_id: r for r in pii.find(docs, model).collect()}
    names = {i: [(pii.KINDS[s.kind], s.match) for s in r.added] for i, r in found.items()}
    assert names[plain] == [("card", "4111.1111.1111.1111")] and names[plain + 1] == []
    assert names[plain + 2][0][0] == "email" and names[plain + 3] == [("ip", "10[.]1[.]9[.]7")]
    assert all(names[i] == [] for i in range(plain) if i % 6 in (0, 1, 2, 3)) and all(names[i][0][0] == "secret" for i in range(plain) if i % 6 == 4)
    for r in pii.redacted(docs, model).collect():
        text, out, at = texts[r.doc_id], "", 0
        for s in sorted([*found[r.doc_id].base, *found[r.doc_id].added], key=lambda s: (s.start, s.kind, s.end)):
            if s.start >= at:
                out += text[at : s.start] + f"<{pii.KINDS[s.kind]}>"
            at = max(at, s.end)
        assert r.text == out + text[at:]
    assert {r.doc_id: r.text for r in pii.redacted(docs.where(f"doc_id >= {plain}"), model).collect()}[plain + 5] == "<email>, <ip>. <card>; <phone>!"


def test_long_texts_with_many_spans_take_linear_time(spark):
    model = pii.train(table(spark, SF, "documents"))
    long = " ".join(f"u{i}@h.example.com {i % 256}.2.3.4 4111.1111.1111.1111 +1 212 555 {1000 + i % 9000}" for i in range(14_000))
    docs = documents(spark, [long, long[: len(long) // 2], *ODD])
    assert len(long) > 900_000
    t = time.perf_counter()
    got = {r.doc_id: (r.base, r.added) for r in pii.find(docs, model).select("doc_id", F.size("base").alias("base"), F.size("added").alias("added")).collect()}
    cut = {r.doc_id: r.text for r in pii.redacted(docs, model).collect()}
    assert time.perf_counter() - t < 240
    assert got[0][0] == len(brute(long)) and got[1][0] == len(brute(long[: len(long) // 2]))
    assert cut[0].count("<email>") == 14_000 and "@" not in cut[0]
    assert cut[2] == cut[3] == "" and cut[8] == "x" * 20000
