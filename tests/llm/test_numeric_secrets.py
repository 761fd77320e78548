"""Secrets of digits only, which look like card numbers."""

from clustertune.llm import pseudonyms
from tests.llm.test_text import docs


def test_numeric_secrets(spark):
    bad = "1234567890123456"  # fails Luhn
    values = [f"password={bad}", f'x token = "{bad}"', f"a@b.password={bad} end", f"api_key={bad}789", f"card {bad}", "password=4111111111111111", f"pass={bad}"]
    got = {r["doc_id"]: r for r in pseudonyms.pseudonymised(docs(spark, values)).collect()}
    assert all(bad not in got[i]["text"] and got[i]["n_hex_secret"] == 1 for i in range(4))
    assert got[0]["text"][len("password="):] == got[1]["text"][len('x token = "'):-1]  # linked
    assert got[4]["text"] == values[4] and got[6]["text"] == values[6] and got[5]["n_card"] == 1 and values[5] != got[5]["text"]
