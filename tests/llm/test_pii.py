import hashlib
import re

import numpy as np

from privcube.llm import common, pii


def luhn(d):
    return sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(reversed(d))) % 10 == 0


def brute(text):
    out = [("email", m.start(), m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [("ip", m.start(), m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub("[^0-9]", "", m[0])
        if 16 <= len(d) <= 19 and luhn(d):
            out.append(("card", m.start(), m.end()))
    out += [("phone", m.start(), m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 8 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return out


TEXTS = [
    None, "", "é me@x.com,a@b.c_d@e.f a@b@c.d foo@bar .x%@y-z.co.uk. 1.2.3.4.5.6.7.8 256.1.1.1 0001.02.3.255 999999999999.1.1.1",
    "4111 1111 1111 1111 4111-1111-1111-1112 41111111111111111111 378282246310005 6304000000000000000-1 +1 (743) 555-3824 +12 +1234567 +49 30 123456-- +1 2 3 (743) 555-3824",
    "9" * 60_000, "+1" + " " * 30_000 + "x", "a" * 60_000 + "@b.c", "1.1.1.1 " * 400,
]


def test_base_against_brute_force(spark):
    docs = spark.createDataFrame([(i, t, "x") for i, t in enumerate(TEXTS)] + [(3, TEXTS[3], "y")], "doc_id long, text string, proposals string")
    rows = pii.detect(docs).collect()
    assert len(rows) == len(TEXTS) + 1
    for r in rows:
        got = [(k, s.start, s.end) for k in pii.BASE for s in r[k]]
        assert got == brute(TEXTS[r.doc_id] or ""), r.doc_id
    assert pii.detect(docs.limit(0)).count() == 0


def test_redaction(spark):
    docs = spark.createDataFrame([(1, "é me@x.com 1.2.3.4 end"), (2, None), (3, "clean text")], "doc_id long, text string")
    out = pii.redact(docs)
    assert dict(map(tuple, out.collect())) == {1: "é [EMAIL] [IP] end", 2: None, 3: "clean text"}
    more = docs.selectExpr("doc_id", "text", "'x' as email", "bigint(0) as n_chars")
    assert sorted(map(tuple, pii.redact(more).collect())) == [(1, "é [EMAIL] [IP] end", "x", 18), (2, None, "x", 0), (3, "clean text", "x", 10)]


def test_trees_learn():
    x = np.array([[a, b] for a in range(3) for b in range(2)], float)
    n = np.full(6, 50.0)
    y = np.array([0, 50, 0, 50, 50, 50.0])
    p = 1 / (1 + np.exp(-pii.boosted(x, y, n).score(x)))
    assert (np.abs(p - y / n) < 0.1).all()


def test_query(spark, sf):
    import duckdb

    text = dict(duckdb.sql(f"select doc_id, text from '{sf}/documents.parquet'").fetchall())
    rows = pii.op8_pii(spark, sf).collect()
    assert len(rows) == len(text)
    for r in rows:
        want = brute(text[r.doc_id])
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(k == x for k, _, _ in want) for x in pii.BASE]
        assert r.base_sha256 == hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in want).encode()).hexdigest()
        assert all(f"{k}:{a}:{b}" in r.spans for k, a, b in want)


def test_planted_without_a_base_span_are_redacted(spark):
    """Id numbers, bank accounts and unprefixed phones, among many decoys and base spans, in both folds."""
    decoys = ["order 000-12-3456 here", "code GB82 WEST 1234 5698 7654 33 was wrong", "sizes 100 200 3000 and", "ref 1234567890123456 end"]
    bases = ["write to me@x.com now", "ring +1 (743) 555-3824 now", "card 4111 1111 1111 1111 now"]
    texts = [(t + f" w{i}") for i in range(60) for t in decoys + bases]
    planted = {
        "is 123-45-6789 mine": "[ID_NUMBER]", "pay DE89 3704 0044 0532 0130 00 soon": "[BANK_ACCOUNT]", "pay DE89370400440532013000 soon": "[BANK_ACCOUNT]",
        "an ES91 2100 0418 4502 0005 1332 OK": "[BANK_ACCOUNT]", "FR1420041010050500013M02606": "[BANK_ACCOUNT]", "ask 212-555-0187 or so": "[LOCAL_PHONE]", "ask (212) 555-0187 or so": "[LOCAL_PHONE]", "Tel: 212 555 0187": "[LOCAL_PHONE]",
    }
    for copies in (1, 12):
        rows = list(enumerate(texts + [t for t in planted for _ in range(copies)]))
        got = pii.redact(spark.createDataFrame(rows, "doc_id long, text string")).collect()
        seen = {rows[r.doc_id][1]: r.text for r in got}
        for t, mark in planted.items():
            assert mark in seen[t] and "0187" not in seen[t] and "6789" not in seen[t], (t, seen[t])
        assert all(seen[t] == t for t in texts if t.startswith(tuple(d[:12] for d in decoys)))


def test_alone_in_the_table(spark):
    for i in range(6):  # any fold
        docs = spark.createDataFrame([(i, "is 123-45-6789 mine")], "doc_id long, text string")
        assert pii.redact(docs).first().text == "is [ID_NUMBER] mine"


def luhn_ok(t):
    return luhn(re.sub("[^0-9]", "", t))


def mod97(t):
    p = t.replace(" ", "")
    return 15 <= len(p) <= 34 and int("".join(str(int(c, 36)) for c in p[4:] + p[:4])) % 97 == 1


def brute_added(text, model):
    """Proposals, features and selection once more, in Python."""
    word = lambda c: 0 if c == "" else 1 if c <= " " else 2 if re.match("[A-Za-z0-9]", c) else 3
    names = "|".join(pii._WORDS[k] for k in ("phone", "number"))
    base, out = brute(text), []
    for i, (kind, (pattern, _)) in enumerate(pii.WIDE.items()):
        for m in re.finditer(pattern, text):
            t, a, b = m[0], m.start(), m.end()
            d = re.sub("[^0-9]", "", t)
            shorter = re.sub(" [A-Z0-9]{1,4}$", "", t)
            checked = {
                "mail_like": "." in t, "local_phone": re.match(r"[(]?[2-9][0-9]{2}[^0-9]+[2-9]", t), "id_number": not re.search("^(000|666|9)|-00-|-0000$", t),
                "digit_run": 13 <= len(d) <= 19 and luhn(d), "bank_account": kind == "bank_account" and (mod97(t) or mod97(shorter)),
            }[kind]
            x = [
                i, sum(len(d) >= k for k in (7, 10, 11, 13, 20)), min(3, len(re.sub("[^ ().-]", "", t))), word(text[a - 1 : a] if a else ""), word(text[b : b + 1]), int(bool(checked)),
                min(2, t.rsplit("@", 1)[-1].count(".")), min(4, len(re.search(r"([^\W\d_]*)[.,;:!?)]*$", t)[1]) // 2), min(4, (b - a) // 6), int(bool(re.search(f"(?<![a-zà-ÿ])(?:{names})(?![a-zà-ÿ])", text[max(0, a - 24) : a].lower()))),
            ]
            if not any(p < b and a < q for _, p, q in base) and kind in model.thresholds and model.score(np.array([x], float))[0] >= model.thresholds[kind] - 1e-9:
                out.append((a, pii.PREFERENCE.index(kind), b, kind))
    kept, at = [], 0
    for a, _, b, kind in sorted(out):
        if a >= at:
            kept.append((kind, a, b))
            at = b
    return kept


def planted(r, n):
    """Texts with known spans: base kinds, kinds that only the method adds, and decoys of every generator."""
    digits = lambda k: "".join(r.choice("0123456789") for _ in range(k))

    def card(k):
        d = r.choice("3456") + digits(k - 2)
        return next(d + c for c in "0123456789" if luhn(d + c))

    def iban():
        body = digits(18)
        return next(f"DE{k:02d}{body}" for k in range(2, 99) if mod97(f"DE{k:02d}{body}"))

    local = lambda: f"{r.randint(2, 9)}{digits(2)}", lambda: f"{r.randint(2, 9)}{digits(2)}", lambda: digits(4)
    true = [
        lambda: f"({local[0]()}) {local[1]()}-{local[2]()}", lambda: f"{local[0]()}-{local[1]()}-{local[2]()}", lambda: f"{r.randint(100, 599)}-{r.randint(10, 99)}-{r.randint(1000, 9999)}", iban, lambda: card(15),
        lambda: f"jürgen.{digits(2)}@müller.de",
    ]
    base = [lambda: f"+1 ({local[0]()}) {local[1]()}-{local[2]()}", lambda: card(16), lambda: f"a{digits(2)}@mail{digits(1)}.example.com", lambda: "10.20.30.40"]
    false = [lambda: f"000-{digits(2)}-{digits(4)}", lambda: f"token=x{digits(12)}ab", lambda: f"GB00WEST{digits(14)}" if not mod97(f"GB00WEST{digits(14)}") else "none", lambda: "me@home", lambda: f"x{digits(9)}y"]
    rows, want = [], {}
    for i in range(n):
        kind = r.choice(("true", "base", "false"))
        span = r.choice({"true": true, "base": base, "false": false}[kind])()
        rows.append((i, f"some words {span} and more"))
        if kind == "true":
            want[i] = (11, 11 + len(span))
    return rows, want


def test_added_spans_against_brute_force_and_truth(spark):
    """The method's own spans equal those of a plain reimplementation; on planted data their precision
    and recall are measured against what was planted, which no label or feature knows."""
    import random

    rows, want = planted(random.Random(4), 1500)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    proposals = common.written(pii.found(docs), "t")
    model = pii.fit(proposals)
    got = {r.doc_id: [(s.kind, s.start, s.end) for s in r.added] for r in pii.selected(proposals, model).collect()}
    for i, text in rows:
        assert got[i] == brute_added(text, model), text
    added = {(i, s[1:]) for i, found in got.items() for s in found}
    right = {(i, s) for i, s in want.items()}
    assert len(added & right) / len(added) >= 0.97 and len(added & right) / len(right) >= 0.95, (len(added), len(right), len(added & right))


def test_calibration_is_monotone_and_exact():
    steps = pii.calibrated(np.array([0.0, 1, 2, 3, 4]), np.array([0.0, 5, 2, 9, 10]), np.array([10.0, 10, 10, 10, 10]))
    assert [t for t, _ in steps] == [0.0, 1.0, 3.0, 4.0] and np.allclose([p for _, p in steps], [0, 0.35, 0.9, 1])


def test_null_ids_and_clashing_names(spark):
    rows = [(None, "call (212) 555-0187 or me@x.com", "a"), (None, None, "b"), (1, "call (212) 555-0187 or me@x.com", "c")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, email string").selectExpr("*", "1 as added", "2 as row_", "3 as whole_")
    out = pii.redact(docs)
    assert out.columns == docs.columns and sorted(r.email for r in out.collect()) == ["a", "b", "c"]
    assert {r.text for r in out.collect() if r.text} == {"call [LOCAL_PHONE] or [EMAIL]"}
    assert pii.detect(docs).count() == 3
