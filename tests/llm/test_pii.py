import hashlib
import random
import re

from pyspark.sql import functions as F

from tessera.llm.pii import find_pii, pii_digest, redacted


def luhn(d):
    return sum(int(c) if k % 2 == 0 else sum(divmod(2 * int(c), 10)) for k, c in enumerate(reversed(d))) % 10 == 0


def plain(text):
    out = []
    for k, (kind, pattern) in enumerate(
        [("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")]
    ):
        for m in re.finditer(pattern, text):
            d = re.sub("[^0-9]", "", m[0])
            if kind == "ip" and any(int(p) > 255 for p in m[0].split(".")):
                continue
            if kind == "card" and not (14 <= len(d) <= 19 and luhn(d)):
                continue
            if kind == "phone" and not 10 <= len(d) <= 15:
                continue
            out.append((m.start(), k, kind, m.end()))
    return sorted(out)


def digest(text):
    return ",".join(f"{k}:{s}:{e}" for s, _, k, e in plain(text))


def compare(spark, texts):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").withColumn("spans", F.lit(1)).withColumn("kind", F.lit("clash"))
    got = {r.doc_id: r for r in pii_digest(docs).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        want = plain(t or "")
        assert got[i].base_sha256 == hashlib.sha256(digest(t or "").encode()).hexdigest(), (t, got[i], digest(t or ""))
        assert [got[i][f"n_{k}"] for k in ("email", "ip", "card", "phone")] == [sum(x[2] == k for x in want) for k in ("email", "ip", "card", "phone")]
        assert set(digest(t or "").split(",")) - {""} <= set(got[i].spans.split(","))
    return got


def test_against_plain_search(spark):
    rng = random.Random(5)
    parts = ["a@b.co", "x.y@", "@", "1.2.3.4", "300.1.1.1", "0001.2.3.4", "4111 1111 1111 1111", "4111-1111-1111-1112", "+1 (800) 555-1234", "+44", "é漢😀", " ", "-", ".", "7", "_", "%", "a@b.c_d@e.f", "99999999999999999999999999999.1.1.1"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randrange(0, 30))) for _ in range(300)]
    compare(spark, [*texts, None, "", "x" * 3000, "1" * 3000, "1 " * 50_000, "a.b@c.d " * 700, "1.2.3.4 é " * 300, "a" * 3000 + "@"])


def test_table(spark, sf_dir):
    texts = [r.text for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("text").collect()]
    compare(spark, texts)


def test_added_kinds_and_redaction(spark):
    docs = spark.createDataFrame([(1, "IBAN DE89 3704 0044 0532 0130 00 and DE88 3704 0044 0532 0130 00."), (2, "his ssn is 123-45-6789, not 555-45-6789 x"), (3, "order 123-45-6789"), (4, "mail a@b.co or +1 800 555 1234!")], "doc_id bigint, text string")
    rows = {r.doc_id: r for r in find_pii(docs).withColumn("clean", redacted(F.col("found_text"), F.col("spans"))).collect()}
    assert rows[1].clean.startswith("IBAN <IBAN> and DE88")
    assert rows[2].clean.startswith("his ssn is <SSN>")
    assert rows[3].spans == [] and rows[3].clean == "order 123-45-6789"
    assert rows[4].clean == "mail <EMAIL> or <PHONE>!"
    assert pii_digest(docs.limit(0)).count() == 0


def test_very_many_spans(spark):
    """A text with a hundred thousand spans, counted, located and replaced."""
    import re

    from pyspark.sql import functions as F

    from tessera.llm.pii import find_pii, redacted

    parts = ["a{0}@b.co", "é 1.2.3.{1}", "+1 555 {2} 777"]
    text = "".join(parts[i % 3].format(i, i % 200, 1000 + i % 9000) + ("漢 and " if i % 7 else "x" * (i % 90) + " mail ") for i in range(100_000))
    docs = spark.createDataFrame([(1, text), (2, "none"), (3, "x" * 5000 + " a@b.co " + "y" * 5000)], "doc_id bigint, text string")
    rows = {r.doc_id: r for r in find_pii(docs).select("doc_id", "spans", redacted(F.col("found_text"), F.col("spans")).alias("out")).collect()}
    assert len(rows[1].spans) > 90_000 and all(text[s.start : s.end] == s.value for s in rows[1].spans)
    want, at = [], 0
    for s in rows[1].spans:
        if s.start >= at:
            want += [text[at : s.start], f"<{s.kind.upper()}>"]
        at = max(at, s.end)
    assert rows[1].out == "".join(want) + text[at:] and rows[2].out == "none" and rows[3].out == "x" * 5000 + " <EMAIL> " + "y" * 5000
    # The score says whether a word stands within 48 code points before the span.
    for s in rows[1].spans[:2000]:
        if s.kind == "email":
            assert (s.score > 0.9) == bool(re.search(r"\b(?:mail|contact|write|address)", text[max(0, s.start - 48) : s.start].lower())), s


def test_secrets(spark):
    from tessera.llm.pii import find_pii

    key = "04dbebab91ab85687d33eeaaf9ac699e1188f962"
    texts = [f'token = "{key}"', f"see {key}", "token = " + "a" * 40, "key AKIA" + "AB12CD34EF56GH78"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {r.doc_id: [s.value for s in r.spans if s.kind == "secret"] for r in find_pii(docs).collect()}
    assert got == {0: [key], 1: [], 2: [], 3: ["AKIA" + "AB12CD34EF56GH78"]}
