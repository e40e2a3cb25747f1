"""The licence scan's query: documents and pages in one scan, directories with an effect."""

from polymap.llm.licence_texts import TEMPLATES
from polymap.llm.queries import op10_licence_scan


def test_pages_inherit_and_documents_do_not(spark, tmp_path):
    whole = max((text for _, text in TEMPLATES), key=len)
    spark.createDataFrame([(1, whole), (2, "no words of that kind"), (3, None)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    pages = [(1, "https://h.org/a/LICENSE", f"<p>{whole}</p>"), (2, "https://h.org/a/b/x.html", "<p>plain</p>"), (3, "https://h.org/c/x.html", "<p>plain</p>")]
    spark.createDataFrame(pages, "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    found = {(r["doc_id"], r["page_id"]): (r["licence"], r["origin"]) for r in op10_licence_scan(spark, str(tmp_path)).collect()}
    assert len(found) == 6 and found[2, None] == found[3, None] == found[None, 3] == (None, None)
    assert found[1, None][0] == found[None, 1][0] == found[None, 2][0] is not None
    assert found[None, 2][1] == "inherited" and found[1, None][1] != "inherited"
