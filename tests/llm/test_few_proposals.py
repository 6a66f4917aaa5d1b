"""A small table's personal data is found as it would be beside many others."""

from tally.llm.pii import personal_data


def test_proposals_of_a_small_table_are_added(spark):
    texts = ["my ssn 123-45-6789", "password=abc123xyz", "nothing here", None, "mail a@b.co and 123-45-6789"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {r.doc_id: {(x.kind, x.s, x.e) for x in r.added} for r in personal_data(docs).collect()}
    assert ("ssn", 7, 18) in got[0] and ("secret", 0, 18) in got[1] and ("ssn", 16, 27) in got[4]
    assert got[2] == got[3] == set()
