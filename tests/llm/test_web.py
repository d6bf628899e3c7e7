import hashlib
import html
import re

import pytest
from pyspark.sql import functions as F

from geosyn.llm import html_text as ht
from geosyn.llm import url_filter as uf
from geosyn.llm import warc as wc
from geosyn.storage import fresh_path

URLS = [
    (1, "http://A.Example.ORG/es/1"), (2, "https://example.org/en/12?x=/y"), (3, "https://sub.example.org/en/2"), (4, "ftp://example.com/de/"), (5, "x://deep.com/fr/a#b"), (6, None), (7, "no scheme/org/"),
    (8, "http://orgs/"), (9, "http://"), (10, "http://example.org?x"), (11, "a://b://example.com/de/"), (12, "http://example.org/es"), (None, "http://com/de/x"), (13, "http://\u00c9X.com/fr/"), (14, "http://q.net/" + "9" * 5000), (1, "http://A.Example.ORG/es/1"),
]


def judged(url):
    host, path = "", ""
    if url is not None and "://" in url:
        rest = url.split("://", 1)[1]
        host = re.split(r"[/?#]", rest)[0]
        host = re.sub("[A-Z]", lambda m: m[0].lower(), host)
        path = re.split(r"[?#]", rest[len(host) :])[0]
    fits = [(len(h + p), h + p, v) for h, p, v in uf.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return host, path, max(fits)[1] if fits else None, max(fits)[2] if fits else None


def test_rules_against_brute_force(spark):
    df = spark.createDataFrame([(*u, "clash", "c") for u in URLS], "page_id long, url string, host string, rule string")
    got = uf.judge_urls(df).collect()
    assert len(got) == len(URLS)
    key = lambda x: tuple("" if v is None else str(v) for v in x)
    plain = [(i, *judged(u)) for i, u in URLS]
    assert sorted((key((r["id"], r["host"], r["path"], r["rule"])) for r in got)) == sorted(key(x[:4]) for x in plain)
    by_rule = sorted(key((r["id"], r["host"], r["path"], r["verdict"])) for r in got if r["rule"] is not None)
    assert by_rule == sorted(key((i, h, p, v)) for i, h, p, rule, v in plain if rule is not None) and len(by_rule) > 5
    assert {r["verdict"] for r in got} <= {"allow", "block"}
    assert uf.judge_urls(df.limit(0)).count() == 0


def plain_templates(rows, fan_out=16, z=2.0, strength=10.0):
    """(host, path, good or None) → verdicts of the template tree in plain Python: wildcards, merges level by level, smoothed purity."""

    def general(s):
        stem = re.sub(r"\.[A-Za-z]{1,5}$", "", s)
        variable = re.fullmatch(r"[0-9]+", stem) or re.fullmatch(r"[0-9a-fA-F-]{8,}", stem) or (re.search("[0-9]", stem) and len(stem) >= 6) or len(stem) > 32
        return "*" + s[len(stem) :] if variable else s

    nodes = {}
    for h, p, g in rows:
        raw = "/".join(general(s) for s in p.split("/")[1:])
        n = nodes.setdefault((h, raw), [raw.split("/"), 0, 0])
        n[1] += g is not None
        n[2] += g or 0
    level = 0
    while any(len(n[0]) > level for n in nodes.values()):
        kids = {}
        for (h, _), (segs, lab, good) in nodes.items():
            if len(segs) > level:
                c = kids.setdefault((h, tuple(segs[:level])), {}).setdefault(segs[level], [0, 0])
                c[0] += lab
                c[1] += good
        for (h, _), n in nodes.items():
            own = kids.get((h, tuple(n[0][:level])), {}) if len(n[0]) > level else {}
            if len(own) > fan_out:
                lab, good = (sum(c[k] for c in own.values()) for k in (0, 1))
                p = (good + 1) / (lab + 2)
                c = own[n[0][level]]
                if not (c[0] > 0 and abs(c[1] / c[0] - p) > z * (p * (1 - p) / c[0]) ** 0.5):
                    n.append("*")
        for n in nodes.values():
            if len(n) > 3:
                n[0] = [*n[0][:level], n.pop(), *n[0][level + 1 :]]
        level += 1
    mine, wide = {}, {}
    for (h, _), (segs, lab, good) in nodes.items():
        for store, key in ((mine, (h, *segs)), (wide, tuple(segs))):
            c = store.setdefault(key, [0, 0])
            c[0] += lab
            c[1] += good
    prior = (sum(n[2] for n in nodes.values()) + 1) / (sum(n[1] for n in nodes.values()) + 2)
    out = {}
    for (h, raw), (segs, _, _) in nodes.items():
        a, m = wide[tuple(segs)], mine[(h, *segs)]
        purity = (m[1] + strength * (a[1] + strength * prior) / (a[0] + strength)) / (m[0] + strength)
        out[h, raw] = "/" + "/".join(segs), purity
    return out, general


def test_template_verdicts_against_plain_version(spark):
    """All pages of sf0.01, labelled by the rules, and urls of many depths with labels of their own."""
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    rng = __import__("random").Random(4)
    made = [(k, f"http://h{k % 3}.net/" + "/".join(rng.choice(["a", "b", f"w{rng.randint(0, 40)}x", str(rng.randint(1, 99)), chr(97 + rng.randint(0, 25))]) for _ in range(rng.randint(1, 5)))) for k in range(1500)]
    given = [(k, int(rng.random() < (0.9 if "a" in u[12:].split("/") else 0.2))) for k, u in made if k % 2]
    for df, labels in ((pages, None), (spark.createDataFrame(made, "page_id long, url string"), spark.createDataFrame(given, "id long, good int"))):
        got = uf.judge_urls(df, labels=labels, **({} if labels is None else {"rules": []})).collect()
        good = {} if labels is None else dict(given)
        rows = [(r["host"], r["path"], good.get(r["id"]) if labels is not None else (None if r["rule"] is None else int(r["verdict"] == "allow"))) for r in got]
        want, general = plain_templates(rows)
        for r in got:
            raw = "/".join(general(s) for s in r["path"].split("/")[1:])
            template, purity = want[r["host"], raw]
            assert r["template"] == template and abs(r["purity"] - purity) < 1e-9
            if r["rule"] is None:
                assert r["verdict"] == ("block" if purity < 0.5 else "allow")


def test_templates_learn_from_labels(spark):
    """Bad and good path families on many hosts; a host without labels gets the families' verdicts, a bad host only its own."""
    rows, labels = [], []
    for h in range(6):
        for k in range(40):
            for fam, good in (("news", 1), ("casino", 0)):
                i = len(rows)
                rows.append((i, f"http://h{h}.net/{fam}/{k}.html"))
                if h < 5:
                    labels.append((i, good))
    got = uf.judge_urls(spark.createDataFrame(rows, "page_id long, url string"), labels=spark.createDataFrame(labels, "id long, good int"), rules=[]).toPandas()
    assert (got[got["path"].str.contains("casino")]["verdict"] == "block").all() and (got[got["path"].str.contains("news")]["verdict"] == "allow").all()
    assert set(got["template"]) == {"/casino/*.html", "/news/*.html"}


def test_similar_branches_merge(spark):
    rows = [(i, f"http://a.net/{chr(97 + i % 26)}{chr(97 + i // 26)}/x", 1) for i in range(200)] + [(900 + i, "http://a.net/bad/x", 0) for i in range(80)]
    df = spark.createDataFrame(rows, "page_id long, url string, g int")
    got = uf.judge_urls(df, labels=df.select(F.col("page_id").alias("id"), F.col("g").alias("good")), rules=[]).toPandas()
    assert set(got["template"]) == {"/*/x", "/bad/x"}
    assert (got["verdict"] == "block").sum() == 80


def article(page):
    a = re.search(r"<article>(.*?)(</article>|\Z)", page, re.S)[1]
    return "\n\n".join(z for z in (" ".join(html.unescape(re.sub(r"<[^>]+>", " ", y)).split()) for y in re.split(r"</?(?:p|h1)>", a)) if z)


def test_extraction_on_pages(spark, sf):
    p = spark.read.parquet(f"{sf}/pages.parquet").withColumn("text", F.lit("clash"))
    got = ht.extract(p, ["page_id", "html"]).collect()
    assert len(got) == p.count() and all(r["n_chars"] == len(r["text"]) for r in got)
    assert sum(r["text"] == article(r["html"]) for r in got) >= 0.97 * len(got)


def test_extraction_held_out_layouts():
    field, right, blocks = ht.default_field(), 0, 0
    for page, labels in ht.labelled_pages(80, seed=4321):
        found = ht.leaf_blocks(page)
        right += sum(int(a) == b for a, b in zip(field.decode(found), labels))
        blocks += len(labels)
    assert right / blocks > 0.985


def test_viterbi_is_the_best_path():
    from itertools import product

    field = ht.default_field()
    page, _ = ht.labelled_pages(1, seed=77)[0]
    blocks = ht.leaf_blocks(page)[:9]
    u = field.unary(ht.block_features(blocks))

    def score(y):
        s = sum(w for w, k in zip(u, y) if k)
        return s + sum(field.step[int(b.parent == a.parent)][y[k]][y[k + 1]] for k, (a, b) in enumerate(zip(blocks, blocks[1:])))

    best = max(product((0, 1), repeat=len(blocks)), key=score)
    assert score([int(x) for x in field.decode(blocks)]) == pytest.approx(score(best))


@pytest.mark.parametrize("page", [None, "", "   ", "<", "plain words only", "<p>a<p>b", "<!-- x", "<script>x", "<div class='a\"><p>x</p>", "<p>" * 3000 + "deep", "<li>a<li>b</ul></p></div>", "&amp;&lt;p&gt;&nbsp;&#0;&#x1F600;", "<table><tr><td>a<td>b<tr><td>c</table>", "<p>x</p><article", "\ud83d\ude00"])
def test_extraction_odd_pages(page):
    text = ht.main_text(page, ht.default_field())
    assert isinstance(text, str) and "<script" not in text


def test_extraction_is_linear_in_length():
    import time

    page = "<html><body><article>" + "<p>some words of text, and <b>more</b>.</p>" * 40_000 + "</article>" + "<a href='x" * 2000
    t = time.time()
    ht.main_text(page, ht.default_field())
    assert time.time() - t < 60


BODIES = [(1, "u1", "x" * 2000), (2, "u2", "x" * 2000), (3, None, "x" * 2000), (4, "u\r\n4", "small"), (5, "u5", "small"), (6, "u6", None), (7, "u7", ""), (8, "u8", "\u00e9\r\n\r\n" * 400), (8, "u8", "\u00e9\r\n\r\n" * 400), (9, "u9", "z" * 3_000_000), (10, "u10", "y" * 1000), (11, "u11", "y" * 1000), (12, "u12", "y" * 999), (13, "u13", "y" * 999), (None, "un", "x" * 2000)]


@pytest.fixture(scope="module")
def archive(spark):
    pages = spark.createDataFrame([(*b, "clash", 1) for b in BODIES], "page_id long, url string, html string, payload string, file int").repartition(3)
    path = fresh_path(spark, "warc")
    wc.write_warc(wc.plan_records(pages), path)
    return path


def test_warc_round_trip(spark, archive):
    got = wc.read_warc(spark, archive).collect()
    assert len(got) == len(BODIES)
    body = {i: (b or "").encode() for i, _, b in BODIES}
    for r in got:
        want = body[r["page_id"]]
        again = [i for i, b in body.items() if b == want and i is not None]
        revisit = len(want) >= 1000 and r["page_id"] != max(again)
        assert r["payload_digest"] == hashlib.sha1(want).hexdigest() and r["payload_bytes"] == len(want)
        assert r["record_type"] == ("revisit" if revisit else "response") and r["refers_to"] == (max(again) if revisit else None)
        assert r["payload"] is None if revisit else bytes(r["payload"]) == want


def test_warc_predicates_reach_the_reader(spark, archive):
    df = wc.read_warc(spark, archive, payload=False).filter("record_type = 'revisit' AND page_id IN (1, 2, 10)")
    assert sorted(r["page_id"] for r in df.collect()) == [1, 2, 10]
    reader = wc._Reader({"path": archive, "payload": "false"})
    from pyspark.sql.datasource import EqualTo, GreaterThan, IsNotNull

    assert list(reader.pushFilters([EqualTo(("record_type",), "revisit"), GreaterThan(("payload_bytes",), 1500), IsNotNull(("file",))])) == [IsNotNull(("file",))]
    rows = [row for p in reader.partitions() for row in reader.read(p)]
    assert {row[0] for row in rows} == {1, 2, None} and all(row[6] is None for row in rows)


def test_warc_foreign_and_empty(spark, tmp_path):
    import gzip

    one = wc.record(1, "u", "response", "d", 3, None, b"abc")
    two = wc.record(2, "u", "response", "d", 500_000, None, b"q" * 500_000)
    (tmp_path / "plain.warc").write_bytes(one + two + one)
    (tmp_path / "other.warc.gz").write_bytes(gzip.compress(two) + gzip.compress(one))
    got = wc.read_warc(spark, f"file://{tmp_path}").orderBy("page_id").collect()
    assert [(r["page_id"], len(r["payload"])) for r in got] == [(1, 3)] * 3 + [(2, 500_000)] * 2
    assert wc.read_warc(spark, f"file://{tmp_path}").filter("page_id = 1").count() == 3
    (tmp_path / "empty").mkdir()
    assert wc.read_warc(spark, f"file://{tmp_path}/empty").count() == 0


def test_warc_without_rows(spark):
    path = fresh_path(spark, "warc")
    wc.write_warc(wc.plan_records(spark.createDataFrame([], "page_id long, url string, html string")), path)
    assert wc.read_warc(spark, path).count() == 0
