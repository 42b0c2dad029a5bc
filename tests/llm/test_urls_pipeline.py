import re

import pytest

from evenkeel.llm import url_rules
from evenkeel.llm.components import components

PAGES = [
    (0, "https://A.com/en/1", None),
    (1, "http://x.net/p", '<link href="https://a.com/en/9" rel="canonical">'),
    (2, "http://y.net/q?z=1#top", '<meta http-equiv="refresh" content="0; url=http://x.net/p">'),
    (3, "http://example.com/en/7", "<LINK REL='canonical' HREF='/other'>"),
    (4, "http://example.com/other", ""),
    (5, "http://b.org/es/1", '<link rel=canonical href="//example.com/other">'),
    (6, "http://b.org/fr/1", '<link rel="canonical" href="http://b.org/es/1">'),
    (7, None, '<link rel="canonical" href="http://a.com/en/">'),
    (8, "no scheme", '<link rel="canonical" href="http://a.com/en/">'),
    (9, "http://sub.example.net/de/8/x?u=http://z/", ""),
    (10, "http://notexample.net/de/8", ""),
    (11, "http://x.net/p", '<link rel="canonical" href="rel">'),
    (11, "http://x.net/p", None),
    (12, "http://x.net/rel", ""),
    (13, "HTTP://Q.NET/path#frag://x", ""),
]


def brute(pages):
    def parts(url):
        m = re.match(r"(?s)^.*?://([^/?#]*)([^?#]*)(\??[^#]*)", url or "")
        return (m[1].lower(), m[2], m[3]) if m else ("", "", "")

    def rule(url):
        host, path, _ = parts(url)
        fit = [(len(r.host) + len(r.path), r.host + r.path, r.verdict) for r in url_rules.RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
        return max(fit) if fit else None

    def target(base, t):
        if re.match("[A-Za-z][A-Za-z0-9+.-]*://", t):
            return t
        root = re.match("(?s)^(.*?)(://[^/?#]*)", base)
        if t.startswith("//"):
            return root[1] + ":" + t
        if t.startswith("/"):
            return root[0] + t
        return re.match("(?s)^(.*?://[^/?#]*(?:/[^?#]*/|/)?)", base)[1].rstrip("/") + "/" + t

    links = []
    for _, url, html in pages:
        if url and "://" in url:
            for tag in re.findall(r"""(?i)<link\b[^>]*\brel\s*=\s*["']?canonical\b[^>]*>""", html or ""):
                links.append((url, target(url, re.search(r"""(?i)\bhref\s*=\s*["']?([^"'>\s]+)""", tag)[1])))
            for tag in re.findall(r"""(?i)<meta\b[^>]*\bhttp-equiv\s*=\s*["']?refresh\b[^>]*>""", html or ""):
                links.append((url, target(url, re.search(r"""(?i)\burl\s*=\s*["']?([^"'>\s;]+)""", tag)[1])))
    group = {}
    for a, b in links:
        x, y = group.setdefault(parts(a), {parts(a)}), group.setdefault(parts(b), {parts(b)})
        if x is not y:
            x |= y
            for k in y:
                group[k] = x
    said = {}
    for u in {u for pair in links for u in pair}:
        if (r := rule(u)) is not None:
            said.setdefault(parts(u), set()).add(r[2])
    out = []
    for i, url, _ in pages:
        host, path, _ = parts(url)
        r = rule(url)
        inherited = {v for k in group.get(parts(url), ()) for v in said.get(k, ())} if host else set()
        out.append((i, host, path, r and r[1], r[2] if r else min(inherited, default="allow")))
    return sorted(out, key=str)


def test_verdicts(spark):
    df = spark.createDataFrame(PAGES, "page_id long, url string, html string").repartition(3)
    got = sorted((tuple(r) for r in url_rules.judged(df).drop("component").collect()), key=str)
    assert got == brute(PAGES)
    by_id = {r[0]: r for r in got}
    assert by_id[2][4] == "block" and by_id[5][4] == "block" and by_id[9][3] == "example.net/de/8" and by_id[10][3] == "net/de/"


def test_no_pages_and_extra_redirects(spark):
    none = spark.createDataFrame([], "page_id long, url string, html string, node string")
    assert url_rules.judged(none).count() == 0
    df = spark.createDataFrame([(1, "http://u.net/a", None)], "page_id long, url string, html string")
    more = spark.createDataFrame([("http://u.net/a", "http://v.com/en/x"), (None, "http://v.com/")], "url string, target string")
    assert url_rules.judged(df, redirects=more).first()["verdict"] == "block"


def test_components_of_paths_hubs_and_loops(spark):
    edges = [(i, i + 1) for i in range(60)] + [(1000, 1000 + i) for i in range(1, 50)] + [(5, 5), (None, 3), (2000, 2001), (2001, 2000)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert {got[i] for i in range(61)} == {0} and {got[1000 + i] for i in range(50)} == {1000} and got[2001] == 2000 and len(got) == 61 + 50 + 2
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


@pytest.mark.parametrize("name", ["op5_url_rules", "op6_line_dedup", "op7_substring_dedup", "op10_jaccard_join"])
def test_sql(compare, sf, name):
    from evenkeel.llm import queries

    compare(queries.queries()[name], queries.oracle_sql()[name], sf)


def test_pipeline(spark, sf):
    import corpus_pipeline as C
    from evenkeel.llm import jaccard_join, private_data, quality

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    before, kept = docs, []
    for name, stage in C.STAGES[:-1]:
        out = C.written(stage(spark, before, sf))
        assert out.columns == docs.columns and out.count() <= before.count(), name
        kept.append(out)
        before = out
    judged = quality.judged(docs, C.public_tokenizer("piece_bpe_32k.model"))
    assert kept[0].count() == judged.where("kept").count()
    assert kept[1].count() == kept[0].count()
    assert kept[2].count() == jaccard_join.linked_documents(kept[1]).select("component_id").distinct().count()
    assert all(not private_data.base_spans(r["text"]) and len(r["text"]) == r["n_chars"] for r in kept[3].collect())
    pieces = C.run(spark, sf)
    assert {r["doc_id"] for r in pieces.select("doc_id").collect()} == {r["doc_id"] for r in kept[3].select("doc_id").collect()}
