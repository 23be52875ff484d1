"""Queries on small tables of their own."""

from distsky.llm import queries


def test_warc_links_requests_and_metadata(spark, tmp_path):
    pages = [(1, "http://a.example/x", "y" * 1200), (2, "http://b.example", "y" * 1200), (3, "http://c.example", "short"), (4, None, None)]
    spark.createDataFrame(pages, "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    rows = {r.page_id: r for r in queries.op3_warc(spark, str(tmp_path)).collect()}
    assert set(rows) == {1, 2, 3, 4} and rows[1].refers_to == 2 and rows[1].record_type == "revisit"
    assert len({r.request_id for r in rows.values()}) == 4 and all(r.request_id for r in rows.values())
    assert all(r.metadata_bytes == r.payload_bytes == len(html or "") for r, html in ((rows[i], html) for i, _, html in pages))
