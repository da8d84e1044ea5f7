import sys
from pathlib import Path

sys.path.insert(0, str(Path(__file__).parent))
from oracle import same

from focusmatch.llm import urls as U
from focusmatch.llm.q_urls import ORACLE, RULES, op8_url_reputation


def test_query_against_sql(spark):
    for sf in ("/root/testdata/sf0.001", "/root/testdata/sf0.01", "/root/testdata/sf0.1"):
        assert same(op8_url_reputation(spark, sf), ORACLE, sf) > 0


def plain(url):
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    cut = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
    path = rest[cut:]
    end = min([path.find(c) for c in "?#" if c in path], default=len(path))
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:cut]), path[:end]


ODD = [None, "", "example.com/en/7", "http://Example.COM/en/70?x#y", "a://b://c/d", "http://x.example.com", "http://É.net/de/8", "http://example.net/de/81", "http://notexample.net/de/8", "http://com/en/", "http://ES.org/es/\n/x", "http://h?u=http://z/", "http://h#f", "ftp://net/de", "://org/es/", "http://www.example.com/en/7/8"]


def test_parts_rules_and_odd_rows(spark):
    pages = spark.createDataFrame([(k, u, "r", "v") for k, u in enumerate(ODD)] + [(3, ODD[3], "r", "v")], "page_id long, url string, rule string, host string")
    none = spark.createDataFrame([], "host string, bad int")
    got = U.judge(pages, none, RULES).collect()
    assert len(got) == len(ODD) + 1
    for r in got:
        host, path = plain(r.url)
        assert (r.host, r.path) == (host, path), r.url
        fits = [x for x in RULES if (host == x.split("/", 1)[0] or host.endswith("." + x.split("/", 1)[0])) and path.startswith("/" + x.split("/", 1)[1])]
        rule = max(fits, key=len, default=None)
        assert (r.rule, r.verdict) == (rule, RULES.get(rule, "allow"))
    assert U.judge(pages.limit(0), none, RULES).collect() == []
    clash = pages.selectExpr("page_id", "url", "1 as found", "2 as row", "3 as low", "4 as domain", "5 as suffix")
    assert U.judge(clash, none, RULES).where("found = 1 and row = 2 and low = 3 and domain = 4 and suffix = 5").count() == len(ODD) + 1


def test_shrinkage_and_bound(spark):
    rows = [("bad.example.org", int(i < 58)) for i in range(60)] + [("good.example.org", int(i < 2)) for i in range(60)]
    rows += [("new.example.org", 1), (None, 1), ("x.org", None)]
    for k in range(30):
        rows += [(f"h{k}.net", int(i == 0)) for i in range(20)]
    found = {r.host: r for r in U.reputations(spark.createDataFrame(rows, "host string, bad int")).collect()}
    assert found["bad.example.org"].low > 0.8 > found["bad.example.org"].rate - 0.2
    assert found["good.example.org"].low < 0.1
    new = found["new.example.org"]  # one page weighs little against its domain
    assert new.rate < 0.8 and new.low < new.rate - 0.3
    assert len(found) == 33


def test_hosts_without_outcomes_have_the_prior_of_what_is_above(spark):
    # two hosts of one domain are bad throughout, the other domains of the suffix are good
    rows = [(f"{h}.bad.org", 1) for h in ("a", "b") for _ in range(200)] + [(f"www.d{k}.org", int(i == 0)) for k in range(30) for i in range(40)]
    # every domain of another suffix is bad
    rows += [(f"www.d{k}.zz", int(i > 0)) for k in range(30) for i in range(40)]
    # and this domain has bad and good hosts alike, so nothing follows for a third
    rows += [(f"h{k}.mixed.net", k % 2) for k in range(40) for _ in range(20)] + [(f"www.m{k}.net", 0) for k in range(30) for i in range(40)]
    outcomes = spark.createDataFrame(rows, "host string, bad int")
    urls = ["http://c.bad.org/x", "http://www.new.org/", "http://www.new.zz/", "http://h99.mixed.net/", "http://a.bad.org/", "http://www.d3.org/", "no url"]
    got = {r.url: r.verdict for r in U.judge(spark.createDataFrame([(u,) for u in urls], "url string"), outcomes, {}).collect()}
    assert [got[u] for u in urls] == ["block", "allow", "block", "allow", "block", "allow", "allow"]
    # the bound of an unseen host, by hand
    levels = U.posteriors(outcomes)
    w = levels["host"].first().weight
    m = levels["domain"].where("domain = 'bad.org'").first().rate
    low = U.unseen(spark.createDataFrame([("c.bad.org",)], "host string"), levels).first().low
    assert abs(low - (m - U.BOUND * (m * (1 - m) / (w + 1)) ** 0.5)) < 1e-12


def test_registered_domains(spark):
    hosts = {"a.b.example.co.uk": ("example.co.uk", "co.uk"), "x.org:8080": ("x.org", "org"), "10.1.2.3:80": ("10.1.2.3", ""), "com": ("com", "com"), "": ("", "")}
    df = spark.createDataFrame([(h,) for h in hosts], "host string")
    assert {r[0]: (r[1], r[2]) for r in df.select("host", U.domain_of(df.host), U.suffix_of(df.host)).collect()} == hosts
