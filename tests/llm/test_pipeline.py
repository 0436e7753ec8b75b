import re

import corpus_pipeline as c
from tests.llm.test_decontamination import plain_score
from tests.llm.test_minhash import brute

ITEM = "theta eta delta beta kappa epsilon gamma1 alpha2 zeta5 beta eta delta"
INSULTS = "idiot idiot stupid moron clown trash"


def test_stages(spark, sf_dir, tmp_path):
    plain = [(i, f"alpha{i} beta gamma{i % 7} delta epsilon zeta{i} eta theta iota{i % 3} kappa") for i in range(40)]
    toxic = [(100 + i, f"alpha{i} {INSULTS} gamma{i} {INSULTS} delta") for i in range(40)]
    same = " ".join(f"word{k}" for k in range(60))
    extra = [(200, same), (201, same), (202, same + " more"), (203, None), (204, ""), (205, "alpha5 beta gamma5 delta a@b.co epsilon zeta5"), (206, "alpha6 beta gamma6 " + ITEM), (None, "alpha3 beta gamma3 delta epsilon zeta3")]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in plain + toxic + extra], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    labels = spark.createDataFrame([(i, 1, int(i >= 100)) for i, _ in plain + toxic], "doc_id bigint, quality int, toxic int")
    bench = spark.createDataFrame([(1, ITEM)], "item_id bigint, text string")
    d = str(tmp_path)
    for name, df in (("documents", docs), ("labels", labels), ("benchmark", bench)):
        df.write.parquet(f"{d}/{name}.parquet")
    kept, columns = docs, docs.columns
    seen = {}
    for name, stage in c.STAGES:
        kept = stage(spark, kept, d)
        kept.write.parquet(f"{d}/out/{name}")
        kept = spark.read.parquet(f"{d}/out/{name}")
        if name != "bpe":
            assert kept.columns == columns
        seen[name] = kept
    ids = lambda name: {r.doc_id for r in seen[name].select("doc_id").collect()}
    assert not ids("toxicity") & {i for i, _ in toxic} and len({i for i, _ in plain} - ids("toxicity")) <= 1
    texts = [(r.doc_id, r.text) for r in seen["toxicity"].collect()]
    groups = brute(texts)
    assert ids("minhash") == {i for i in groups if groups[i] == i} | {None}
    assert ids("minhash") - ids("decontamination") == {206} and plain_score("abc", "xabc") == 6
    pii = {r.doc_id: r for r in seen["pii"].collect()}
    assert pii[205].text == "alpha5 beta gamma5 delta <EMAIL> epsilon zeta5" and pii[205].n_chars == 46 and pii[203].text is None
    assert not re.search("@", "".join(r.text or "" for r in pii.values()))
    assert seen["bpe"].count() == len(pii)
    assert sorted((r.doc_id or -1, r.ids_sha256) for r in c.run(spark, d).collect()) == sorted((r.doc_id or -1, r.ids_sha256) for r in seen["bpe"].collect())


def test_empty(spark, tmp_path):
    d = str(tmp_path)
    for name, kind in (("documents", "doc_id bigint, text string, lang string, source string, n_chars bigint"), ("labels", "doc_id bigint, quality int, toxic int"), ("benchmark", "item_id bigint, text string")):
        spark.createDataFrame([], kind).write.parquet(f"{d}/{name}.parquet")
    assert c.run(spark, d).count() == 0
