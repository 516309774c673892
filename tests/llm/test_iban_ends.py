from reuse_graph.llm import pii


def test_iban_before_and_after_upper_case_words():
    for code in ("GB82 WEST 1234 5698 7654 32", "GB82WEST12345698765432", "DE89370400440532013000"):
        for before in ("", "pay to ", "AB12 "):
            for after in ("", " OK", " PLEASE PAY", " PLEASE PAY 100 EUR BY MONDAY OR LATER", " please", ". Pay"):
                text = before + code + after
                assert list(pii.confirmed("iban", text)) == [(len(before), len(before) + len(code))], text
    assert list(pii.confirmed("iban", "GB82 WEST 1234 5698 7654 33 OK")) == []
