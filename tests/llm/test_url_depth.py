from geosyn.llm import url_filter as uf


def test_deep_siblings_merge(spark):
    """Slugs below four segments get the verdict of their labelled siblings; one very deep url adds no rounds."""
    rows, labels = [], []
    for fam, good in (("good", 1), ("bad", 0)):
        for k in range(60):
            i = len(rows)
            slug = "".join(chr(97 + int(c)) for c in f"{k:03d}")
            rows.append((i, f"http://a.net/{fam}/b/c/d/e/{slug}"))
            if k < 40:
                labels.append((i, good))
    rows.append((999, "http://a.net/" + "x/" * 3000))
    got = uf.judge_urls(spark.createDataFrame(rows, "page_id long, url string"), labels=spark.createDataFrame(labels, "id long, good int"), rules=[]).toPandas()
    got = got[got["id"] != 999]
    assert set(got["template"]) == {"/good/b/c/d/e/*", "/bad/b/c/d/e/*"}
    assert ((got["verdict"] == "block") == got["path"].str.startswith("/bad")).all()
