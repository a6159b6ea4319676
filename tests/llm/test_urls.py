from pyspark.sql import functions as F

from livejoin.llm import urls

ROWS = [
    (1, "https://A.Example.com/en/7?x"), (2, "http://x.com/en/3"), (3, "nothing"), (4, None), (None, "http://net/de/#"), (5, ""),
    (6, "ftp://EXAMPLE.net/de/8/"), (7, "a://b.org/es/é"), (7, "a://b.org/es/é"), (8, "http://good.site.org"), (9, "http://casino-win.x.org/fr/1"),
    (10, "http://fine.x.org/fr/1?http://y"), (11, "://?/"), (12, "http://badexample.com/en/7"), (13, "http://long.org/" + "a/" * 30_000), (14, "HTTP://h\n/p\nq#"),
]


def test_rules_and_parts(spark):
    pages = spark.createDataFrame([(i, u, "z") for i, u in ROWS], "page_id long, url string, host string")
    got = [tuple(r)[:6] for r in urls.url_filter(pages).collect()]
    assert len(got) == len(ROWS)
    by = {(i, u): (h, p, r, v) for i, u, h, p, r, v in got}
    assert by[1, ROWS[0][1]] == ("a.example.com", "/en/7", "example.com/en/7", "allow")
    assert by[2, ROWS[1][1]] == ("x.com", "/en/3", "com/en/", "block")
    assert by[3, "nothing"] == by[4, None] == by[5, ""] == ("", "", None, "allow")
    assert by[None, "http://net/de/#"] == ("net", "/de/", "net/de/", "allow")
    assert by[6, ROWS[6][1]] == ("example.net", "/de/8/", "example.net/de/8", "block")
    assert by[7, ROWS[7][1]] == ("b.org", "/es/é", "org/es/", "block")
    assert by[11, "://?/"][:2] == ("", "")
    assert by[12, ROWS[13][1]][2] == "com/en/"
    assert by[14, ROWS[15][1]][:2] == ("h\n", "/p\nq")
    assert by[9, ROWS[10][1]][3] == "block" and by[8, ROWS[9][1]][3] == "allow"
    assert urls.url_filter(pages.where("false")).count() == 0


def test_finds_unseen_spelling(spark):
    """The address to judge has no label of its own."""
    good = [(k, f"http://news{k}.site.org/en/{k}") for k in range(200)]
    bad = [(1000 + k, f"http://casino-win{k}.site.org/en/{k}") for k in range(40)]
    label = F.when(F.col("host").startswith("news"), True).when(F.col("host").startswith("casino"), False)
    pages = spark.createDataFrame([*good, *bad, (5000, "http://cas1no-wins.site.org/en/1"), (5001, "http://news-x.site.org/en/1")], "page_id long, url string")
    got = {r.id: r for r in urls.url_filter(pages, accepted=label).collect()}
    assert got[5000].score < min(got[k].score for k, _ in good) and got[5000].verdict == "block" and got[5001].verdict == "allow"
    assert all(got[k].verdict == "block" for k, _ in bad) and sum(got[k].verdict == "allow" for k, _ in good) >= 198


def test_one_class_or_no_label_allows(spark):
    pages = spark.createDataFrame([(k, f"http://site{k}.org/fr/{k}") for k in range(9)], "page_id long, url string")
    for label in (F.lit(True), F.lit(None).cast("boolean")):
        assert {r.verdict for r in urls.url_filter(pages, accepted=label).collect()} == {"allow"}
