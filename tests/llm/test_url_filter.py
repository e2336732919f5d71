from trimatch.llm.url_filter import Rule, RuleBook, Vocabulary, hits, judge_urls

ROWS = [
    (1, "http://WWW.Example.COM/en/1?x#y"), (2, "https://example.com/en/2"), (3, "https://a.b.example.com/en/"), (4, "https://example.com"),
    (5, None), (6, "no scheme casino"), (7, "http://free-bets.example.org/x"), (8, "http://freebets.example.org/free"), (9, "http://a.net/es/q"),
    (10, "http://notexample.com/en/3"), (11, ""), (12, "http://casino.org#f"), (13, "http://free.org/free"), (14, "x" * 100_000), (14, "x" * 100_000),
    (15, "ftp://h?q://z/"), (16, "http://xexample.net/fr"), (17, "http://ÄB.org/p a\nth"),
]


def test_rules_hosts_paths_and_vocabulary(spark):
    df = spark.createDataFrame([(i, u, "clash") for i, u in ROWS], "page_id long, url string, host string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in judge_urls(df).collect()}
    assert got[1] == ("www.example.com", "/en/1", "www.example.com/en/", "allow")
    assert got[2] == ("example.com", "/en/2", "example.com/en/", "block")
    assert got[3] == ("a.b.example.com", "/en/", "example.com/en/", "block")
    assert got[4] == ("example.com", "", None, "allow")
    assert got[5] == ("", "", None, "allow")
    assert got[6] == ("", "", None, "block")
    assert got[7] == ("free-bets.example.org", "/x", None, "block")
    assert got[8][3] == "allow" and got[13][3] == "allow"  # no boundary; one distinct soft term
    assert got[9] == ("a.net", "/es/q", "net/es/", "block")
    assert got[10] == ("notexample.com", "/en/3", "com/", "allow")
    assert got[12] == ("casino.org", "", None, "block")
    assert got[15] == ("h", "", None, "allow")
    assert got[16][2:] == (None, "allow")
    assert got[17] == ("Äb.org", "/p a\nth", None, "allow")
    assert judge_urls(df).count() == len(ROWS) and judge_urls(df.limit(0)).count() == 0


def test_longest_rule_wins_and_block_breaks_ties():
    book = RuleBook((Rule("allow", "a.b", "/"), Rule("block", "a.b", "/"), Rule("allow", "b", "/long/")))
    assert book.find("x.a.b", "/q").action == "block"
    assert book.find("a.b", "/long/1") == Rule("allow", "b", "/long/")
    assert book.find("ab", "/") is None


def test_hits_need_boundaries():
    v = Vocabulary(("casino",), {"win": 1, "free": 1})
    assert hits("casinos win-free window", v.automaton()) == (set(), {"win", "free"})
    assert hits("http://casino", v.automaton()) == ({"casino"}, set())
    assert hits("casino", Vocabulary((), {}).automaton()) == (set(), set())
