import random

import duckdb

from tessera.llm.licenses import license_oracle, scan_licenses

COLUMNS = ["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score"]


def compare(spark, texts):
    docs = spark.createDataFrame([(i, t, 1, "x") for i, t in enumerate(texts)], "doc_id bigint, text string, words int, label string")
    got = sorted(tuple(r) for r in scan_licenses(docs).select(*COLUMNS).collect())
    con = duckdb.connect()
    con.execute("create table documents(doc_id bigint, text varchar)")
    con.executemany("insert into documents values (?, ?)", list(enumerate(texts)))
    assert got == sorted(con.execute(license_oracle()).fetchall())
    return {r[0]: r for r in got}


def test_random_texts_and_edges(spark):
    rng = random.Random(3)
    parts = ["cc", "BY", "by", "nc", "General", "public", "license", "all rights reserved", "MIT", "apache license, version 2.0", "the", "gnu general public license version 3", "é", "x1", "under", "licensed", "\n", "--"]
    texts = [" ".join(rng.choice(parts) for _ in range(rng.randrange(0, 25))) for _ in range(150)]
    got = compare(spark, [*texts, None, "", "cc-by", "Licensed under the Apache License, Version 2.0.", "MIT License", "word " * 20000 + "all  rights\nreserved"])
    assert got[152][5:] == ("cc-by", "cc-by", 0.5)
    assert got[153][6:] == ("apache-2.0", 1.0)
    assert got[154][6:] == ("mit", 0.4)
    assert got[155][3:5] == (20000, 20000)
    assert scan_licenses(spark.createDataFrame([], "doc_id bigint, text string")).count() == 0


def test_whole_licence_texts_and_edits(spark):
    from tessera.llm.licenses import BSD, GPL, MIT, TEMPLATES, index_of

    rng = random.Random(8)

    def edited(text, n):
        w = text.split()
        for _ in range(n):
            w[rng.randrange(12, len(w))] = "changed"
        return " ".join(w)

    texts = [MIT, "Copyright x. " + MIT.upper() + " end", edited(MIT, 30), BSD + " " + GPL.format(2), GPL.format(3) + " all rights reserved", "permission is hereby granted free of", " ".join([MIT] * 40), "permission " * 50_000, "all rights reserved " * 20_000]
    got = compare(spark, texts)
    assert got[0][6:] == ("mit", 1.0) == got[1][6:] and 0.7 < got[2][7] < 1 and set(got[3][6].split(",")) == {"bsd", "gpl", "gpl-2.0"} and got[5][6] == ""
    assert got[8][2] == 20_000 and got[8][4] == 59_997
    postings = index_of({"permission": 5, "is": 90}, 100)
    assert all(len({p for _, p in e}) == len(e) == min(3, len(t.required)) for e, t in zip(postings, TEMPLATES, strict=True))


def test_the_plan_is_native(spark):
    plan = scan_licenses(spark.createDataFrame([(1, "cc by")], "doc_id bigint, text string"))._jdf.queryExecution().executedPlan().toString()
    assert not any(word in plan for word in ("Python", "Arrow", "Pandas"))
