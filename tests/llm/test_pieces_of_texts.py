"""Texts of known kinds of characters are cut as the pre-tokenizer cuts them, and their pieces go to the library's model."""

import random

from routegrid.llm.token_counts import vocabulary
from routegrid.llm.units import PIECES, UnitEncoder

KINDS = [*"abzAZéßøɏ", *"0189", *" \t\n\r\x0b\x0c", *"'.,-_<|>\x00\x1c\x1f\x7f×÷—“”…€→∑", "'s", "'ll", "'VE", "  ", "\n\n", " x", "don't", "<|endoftext|>", "\u00a0", "ª", "²", "\u2028", "你", "\U0001f600"]


def texts(n=4000):
    pick = random.Random(6)
    plain = [k for k in KINDS if k.isascii() and "endoftext" not in k or k in "éßøɏ×÷—“”…€→∑"]
    return ["", *KINDS, "a" * 300 + " b", "\n" * 90] + ["".join(pick.choice(plain if i % 2 else KINDS) for _ in range(pick.randrange(1, 30))) for i in range(n)]


def test_every_text_as_the_library():
    for capacity in (300_000, 50):
        encoder, counter = (UnitEncoder(vocabulary("byte_bpe_50k.json"), ids=ids, capacity=capacity, batch_bytes=3000) for ids in (True, False))
        want = [encoder.tokenizer.encode(t, add_special_tokens=False).ids for t in texts()]
        assert [list(memoryview(b).cast("I")) for b in encoder.encode(texts())] == want
        assert counter.encode(texts()) == [len(w) for w in want]


def test_pieces_of_plain_texts_pass_the_library_by():
    """Every distinct unit went through the pre-tokenizer and a record of its own."""
    encoder, seen = UnitEncoder(vocabulary("byte_bpe_50k.json"), ids=True), []
    encoder._library = lambda units: seen.extend(units) or []
    encoder.encode(["One word, two-words; d'Über “quoted” 12 — x1y2\n\n  end"])
    assert seen == [] and "".join(PIECES.findall(texts()[-1])) == texts()[-1]
