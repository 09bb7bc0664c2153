"""Models of the training-data operators are counted over all rows."""

from pyspark.sql import functions as F

from cellshift.llm import pii


def test_cells_of_personal_data_count_every_document(spark):
    docs = spark.range(20_050).select(F.col("id").alias("doc_id"), F.lit("mail a@b.com").alias("text"))
    assert sum(n for fold in pii.count_cells(docs) for _, _, n in fold) == 20_050


def test_wrappers_are_aligned_over_every_page(spark):
    """One page in sixty is longer than all others and has a group that they lack; the wrapper knows it, and the share of template texts is that of all pages."""
    from cellshift.llm import html_wrapper as H

    page = "<html><body><div class=a><div>Top line {m}</div><p>Some words of page {n} to read</p>{x}</div></body></html>"
    rows = [(n, "http://h.org/%d" % n, page.format(n=n, m="odd" if n == 31 else "all", x="<ul><li>" + "long " * 50_000 + "</li></ul>" if n == 31 else "")) for n in range(60)]
    docs = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(7)
    found = H.host_wrappers(docs).collect()
    assert len(found) == 1 and "(<ul>" in found[0]["pattern"] and found[0]["pattern"].count("?") == 1 and '"Top line all"' in found[0]["wrapper"]
    text = {r["page_id"]: r["text"] for r in H.extract_pages(docs).collect()}
    assert text[3] == "Some words of page 3 to read" and text[31].startswith("Top line odd\nSome words of page 31 to read\nlong long") and len(text) == 60
