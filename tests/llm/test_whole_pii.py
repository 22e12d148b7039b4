"""Account numbers before other blocks of capitals and digits."""

from icebergcube.llm import pii

DOCS = "doc_id long, text string"


def docs_of(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), DOCS)


def test_pii_iban_before_other_blocks(spark):
    texts = [
        "IBAN GB82 WEST 1234 5698 7654 32 BIC DEUTDEFF", "pay GB82 WEST 1234 5698 7654 32 2024 now", "GB82 WEST 1234 5698 7654 32 DE89 3704 0044 0532 0130 00",
        "XX11 2233 4455 6677 GB82 WEST 1234 5698 7654 32", "GB82 WEST 1234 5698 7654 33 BIC DEUTDEFF", "é😀 GB82WEST12345698765432 A", "nothing",
    ]
    gb = "GB82 WEST 1234 5698 7654 32"
    want = [[gb], [gb], [gb, "DE89 3704 0044 0532 0130 00"], [gb], [], ["GB82WEST12345698765432"], []]
    got = {r.doc_id: r.spans for r in pii.digest_columns(docs_of(spark, texts)).collect()}
    for k, (t, values) in enumerate(zip(texts, want, strict=True)):
        spans = [tuple(map(int, s.split(":")[1:])) for s in got[k].split(",") if s.startswith("iban:")]
        assert [t[a:b] for a, b in spans] == values
    out = {r.doc_id: r.text for r in pii.redacted(docs_of(spark, texts)).collect()}
    assert out[0] == "IBAN [IBAN] BIC DEUTDEFF"


def test_pii_context_decides(spark):
    """Three groups of digits are a number of its kind only where words nearby say so."""
    texts = ["my SSN is 123-45-6789 ok", "part no 123-45-6789 in stock", "ssn 000-12-3456, ssn 666-12-3456, ssn 123-00-4567", "social  security: 219-09-9999."]
    got = {r.doc_id: r for r in pii.digest_columns(docs_of(spark, texts)).collect()}
    assert [got[k].n_ssn for k in range(4)] == [1, 0, 0, 1] and got[0].spans == "ssn:10:21"
    assert pii.redacted(docs_of(spark, texts)).where("doc_id = 0").first().text == "my SSN is [SSN] ok"
