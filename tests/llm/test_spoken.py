"""Spoken addresses: found whatever else the document holds, and no sentences beside them."""

import pytest

from stboxes.llm import private_data

SPOKEN = [
    "jane.doe at example.com", "jane.doe at mail.example.com", "jane arroba correo.mx", "jane at example . com", "jane@example . com", "ann at mail dot se", "ann at mail dot fi", "ann at mail dot xyz",
    "ann @ mail dot se", "ann arroba correo punto cl", "jean arobase exemple point lu", "ann dot lee at post dot mail dot no",
]
PLAIN = ["we met at school. It was late", "nobody is at home. In winter", "look at the dot on the wall", "good at sparse dot products", "he was at home. Then he left at noon.", "but at some point we left", "look at main.py"]
BESIDE = ["", " — so", " [at] all", " Привет"]


@pytest.mark.parametrize("beside", BESIDE)
@pytest.mark.parametrize("address", SPOKEN)
def test_spoken_address_is_found(address, beside):
    text = f"please write, {address} , soon{beside}"
    assert [text[a:b] for a, b, k in private_data.find(text)[1] if k == 0] == [address]
    assert "[EMAIL]" in private_data.mask(text) and address not in private_data.mask(text)


@pytest.mark.parametrize("beside", BESIDE)
@pytest.mark.parametrize("text", PLAIN)
def test_sentences_stay(text, beside):
    assert private_data.find(text + beside)[1] == []


def test_hint_passes_over_no_match():
    for text in SPOKEN + ["x at y.z.com", "x\tat\ty.com", "X AT Y.COM", "x klammeraffe y punkt de"]:
        assert not private_data._SPOKEN.search(text) or private_data._SPOKEN_HINT.search(text)
