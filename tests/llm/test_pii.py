"""Base spans against the plain patterns; reliabilities recovered from simulated votes."""

import hashlib
import random
import re

from motifloom.llm import pii as P

PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def good(kind, body):
    ds = [int(c) for c in body if c in "0123456789"]
    if kind == "ip":
        return all(int(p) <= 255 for p in body.split("."))
    if kind == "card":
        return 14 <= len(ds) <= 19 and sum(d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d) for i, d in enumerate(reversed(ds))) % 10 == 0
    return kind != "phone" or 10 <= len(ds) <= 15


def plain(text):
    found = [(m.start(), list(PATTERNS).index(k), f"{k}:{m.start()}:{m.end()}", k) for k, p in PATTERNS.items() for m in re.finditer(p, text or "") if good(k, m[0])]
    return [x[2] for x in sorted(found)], [sum(x[3] == k for x in found) for k in PATTERNS]


FIXED = [None, "", "a@b.c_d@e.f x@y z@@q.r é.t@ü.de me+x@host-1.example.com.", "1.2.3.4.5.6.7.8 999.1.1.1 0001.2.3.255 1..2.3.4", "4111 1111 1111 1111 4111-1111-1111-1112 123",
         "+1 (449) 555-7462, +49 30 1234567 +1 2 +12345678901234567890 é+33.1.22.33.44.55", "9" * 30_000, "a" * 30_000 + "@", "1 " * 20_000, "." * 5000 + "+1" + "-" * 5000 + "2",
         "password=b7db7aa4a5fcc78305 token = \"6394e9feb9cda83477b57ac2\" call (212) 555-0188 or joe(at)mail(dot)com"]


def test_base_spans_against_plain_patterns(spark):
    rng = random.Random(3)
    pieces = ["a@b.co", "x.y@", "1.2.3.4", "300.1.1.1", "4111111111111111", "+1 555 123 4567", "12", "-", " ", "é", ".", "@", "+", "(", "5500-0000-0000-0004", "word", "\n"]
    texts = FIXED + ["".join(rng.choice(pieces) for _ in range(rng.randrange(40))) for _ in range(400)]
    docs = spark.createDataFrame([(i, t, "s") for i, t in enumerate(texts)] + [(3, texts[3], "again")], "doc_id long, text string, spans string").repartition(4)
    model = P.learn(docs)
    rows = P.report(docs, model).collect()
    assert len(rows) == len(texts) + 1
    for r in rows:
        want, counts = plain(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(",".join(want).encode()).hexdigest(), texts[r.doc_id]
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == counts and set(want) <= set(r.spans.split(",") if r.spans else [])
    last = next(r for r in rows if r.doc_id == len(FIXED) - 1)
    assert "secret:9:27" in last.spans and "secret:37:61" in last.spans


def test_reliabilities_are_recovered():
    rng = random.Random(8)
    accuracy, counts = [0.95, 0.8, 0.7, 0.9, 0.6], {}
    for _ in range(20_000):
        true = rng.random() < 0.4
        vs = tuple(0 if rng.random() < 0.3 else (P.YES if (rng.random() < a) == true else P.NO) for a in accuracy)
        counts[vs] = counts.get(vs, 0) + 1
    model = P.estimate([("email", vs, n) for vs, n in sorted(counts.items())])
    for i, a in enumerate(accuracy):
        yes, no = model.reliability[i][1][P.YES], model.reliability[i][1][P.NO]
        assert abs(yes / (yes + no) - a) < 0.05


def test_empty_table(spark):
    none = spark.createDataFrame([], "doc_id long, text string")
    assert P.learn(none) is None and P.report(none, None).count() == 0


def test_many_matches_and_clashing_columns(spark):
    import re
    import time

    text = "".join(f"log {k} from user{k}@host{k % 97}.example.com 10.0.{k % 256}.{k % 251}\n" for k in range(30_000))
    docs = spark.createDataFrame([(1, text, "x", "y"), (2, "a@b.co", "x", "y")], "doc_id long, text string, extra string, kept string")
    began = time.time()
    found = {r.doc_id: r for r in P.find(docs, None).collect()}
    assert time.time() - began < 60 and found[1].extra == "x" and found[2].kept == "y"
    got = [(s.start, s.stop) for s in found[1].base_spans if s.kind == "email"]
    assert got == [m.span() for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)] and len(got) == 30_000
    assert {r.doc_id: (r.n_email, r.n_spans) for r in P.report(docs, None).collect()} == {1: (30_000, 60_000), 2: (1, 1)}
