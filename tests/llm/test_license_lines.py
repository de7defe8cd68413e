"""License lines of texts whose length is that of a license."""

from tessella.llm import license_scan


def test_license_lines_of_a_text_as_long_as_a_license(spark):
    texts = ["foo\nReleased under the MIT License.", "see notes below\nLicensed under the MIT License.", "Released under the MIT License."]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {(r.doc_id, r.scope, r.line_no, r.license_id) for r in license_scan.license_matches(docs).collect()}
    assert got == {(0, "line", 1, "MIT"), (1, "line", 1, "MIT"), (2, "text", -1, "MIT")}
