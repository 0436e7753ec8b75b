import random
import re

from tessera.llm.html_text import CONTENT, TEMPLATE, blocks, common, extract_text


def lcs(a, b):
    best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            best[i + 1][j + 1] = best[i][j] + 1 if x == y else max(best[i][j + 1], best[i + 1][j])
    return best[-1][-1]


def test_common_subsequence():
    rng = random.Random(1)
    for _ in range(300):
        a, b = ([rng.randrange(5) for _ in range(rng.randrange(12))] for _ in range(2))
        at = common(a, b)
        assert len(at) == lcs(a, b) and at == sorted(set(at))
        it = iter(b)
        assert all(a[i] in it for i in at)


def test_blocks():
    page = """<head><title>no</title><script>var t="</p>";</script></head><nav><li>menu</li></nav><div class="ad">buy</div>
    <article><h1>A &amp;  B</h1><p><b>one<br><p>two <i>x</i>y&#233; 3 < 4<!-- <p>no --><div class="comments"><p>said</p></div><form><p>ask</p></form>
    <p title="a>b">three</article><footer>&copy;"""
    assert [t for k, t in blocks(page) if k == CONTENT] == ["A & B", "one", "two xyé 3 < 4", "three"]
    assert {t for k, t in blocks(page) if k == TEMPLATE} == {"menu", "buy", "said", "ask", "©"}
    assert blocks(None) == blocks("") == [] and blocks("<p>" * 5000 + "x") == [(1, "x")]


def test_pages(spark, sf_dir):
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    want = {}
    for r in pages.collect():
        inner = re.search(r"(?s)<article>(.*)</article>", r.html)[1]
        parts = [re.sub(r"<[^>]*>", "", p) for p in re.split(r"<(?:/?h1|/?p|br)>", inner)]
        import html as h

        want[r.page_id] = "\n".join(t for t in (" ".join(h.unescape(p).split()) for p in parts) if t)
    got = {r.page_id: r for r in extract_text(pages).collect()}
    assert {i: r.text for i, r in got.items()} == want and all(r.n_chars == len(r.text) for r in got.values())


def test_differencing_and_edges(spark):
    page = lambda body: f"<div>Site name</div><div>{body}</div><div>Imprint</div>"
    rows = [(1, "http://h.org/a/1", page("first text")), (2, "http://h.org/a/2", page("second text")), (3, "http://h.org/a/2", page("second text")), (4, "http://other.org/x", page("alone")), (5, None, None), (6, "", ""), (7, "http://h.org/b", "<article>Site name</article>")]
    pages = spark.createDataFrame([(*r, "clash", 1) for r in rows], "page_id bigint, url string, html string, text string, lines int")
    got = {r.page_id: r.text for r in extract_text(pages).collect()}
    assert got == {1: "first text", 2: "second text", 3: "second text", 4: "Site name\nalone\nImprint", 5: "", 6: "", 7: "Site name"}
    assert extract_text(pages.limit(0)).count() == 0


def plain_pairs(rows):
    """Text of each page by comparing it with every other page of its host."""
    from urllib.parse import urlsplit

    lines = lambda page: re.findall(r"<div>(.*?)</div>", page)
    first = {}
    for _, url, page in rows:
        key = urlsplit(url).netloc, page
        first[key] = min(first.get(key, urlsplit(url).path), urlsplit(url).path)
    out = {}
    for i, url, page in rows:
        host = urlsplit(url).netloc
        mine = (first[host, page], page)
        others = [(p, x) for (h, x), p in first.items() if h == host and x != page]
        start = lambda p: next((k for k, (a, b) in enumerate(zip(mine[0], p, strict=False)) if a != b), min(len(mine[0]), len(p)))  # noqa: B023, E731
        most = max((start(p) for p, _ in others), default=0)
        out[i] = {"\n".join(t for k, t in enumerate(lines(page)) if k not in set(common(lines(page), lines(x)))) for p, x in others if start(p) == most} or {"\n".join(lines(page))}
    return out


def test_pairs_against_all_pages_of_a_host(spark):
    """Whatever the number of partitions, a page is decided by a page that no other page of its host shares a longer path with."""
    rng = random.Random(7)
    rows = []
    for k in range(160):
        host, path = f"h{rng.randrange(4) ** 2 // 4}.org", "/".join(rng.choice(["a", "bb", "post", str(rng.randrange(30))]) for _ in range(3))
        body = "".join(f"<div>{t}</div>" for t in ["Site name", f"text {rng.randrange(120)}", rng.choice(["more", "less", "other"]), "Imprint"])
        rows.append((k, f"http://{host}/{path}", body))
    rows += [(1000 + k, u, b) for k, (_, u, b) in enumerate(rows[:20])]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    keep = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        found = []
        for n in ("1", "4", "60"):
            spark.conf.set("spark.sql.shuffle.partitions", n)
            found.append({r.page_id: r.text for r in extract_text(pages).collect()})
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", keep)
    want = plain_pairs(rows)
    assert found[0] == found[1] == found[2] and all(found[0][i] in texts for i, texts in want.items())
    assert all(found[0][1000 + k] == found[0][k] for k in range(20))


def test_copies_in_a_row_have_one_text(spark):
    page = lambda body: f"<div>Site name</div><div>{body}</div>"
    rows = [(k, f"http://h.org/a/{k}", page("copied")) for k in range(2000)] + [(5000, "http://h.org/a/zz", page("own")), (5001, "http://h.org/b", page("other"))]
    got = {r.page_id: r for r in extract_text(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert {got[k].text for k in range(2000)} == {"copied"} and got[5000].text == "own" and all(r.n_deleted == r.n_shared == 1 and r.n_blocks == 2 for r in got.values())


def test_long_pages(spark):
    """Many megabytes, very many equal lines, tags and quotes that never close: in time in proportion to the page."""
    big = "<article>" + "".join(f"<p>line {k} of a long page</p>" for k in range(200_000)) + "</article>"
    same = "<div>x</div>" * 30_000
    odd = '<a "' * 200_000 + "<div>" * 100_000 + "</section>" * 100_000 + "tail"
    rows = [(1, "http://h.org/1", big), (2, "http://h.org/2", same + "<div>one</div>"), (3, "http://h.org/3", same[12:] + "<div>two</div>"), (4, "http://h.org/4", odd)]
    got = {r.page_id: r.text for r in extract_text(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got[1].count("\n") == 199_999 and got[3] == "two" and got[4].endswith("tail") and got[2].endswith("one")


def test_divided_alignment(monkeypatch):
    from tessera.llm import html_text

    rng = random.Random(3)
    monkeypatch.setattr(html_text, "TABLE_BITS", 20)
    for _ in range(200):
        a, b = ([rng.randrange(6) for _ in range(rng.randrange(30))] for _ in range(2))
        at = common(a, b)
        assert len(at) == lcs(a, b) and at == sorted(set(at))


def test_only_template_parts_go():
    page = """<article><div class="related work">A</div><div class="notice-of-death">B</div><p><label>C</label> <button>D</button><math>E</math><svg><text>F</text></svg>
    <div class="ad">x</div><div class="comment-list">x</div><ul class="site-nav"><li>x</ul><section class="share buttons">x</section><form><label>x</label></form><select><option>x</select><p>a < b & c<p>1 <2</article>"""
    assert [t for k, t in blocks(page) if k == CONTENT] == ["A", "B", "C DEF", "a < b & c", "1 <2"]
