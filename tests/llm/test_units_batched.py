"""Units that the cache lacks go to the library in batches, also where ids are kept."""

from routegrid.llm.token_counts import vocabulary
from routegrid.llm.units import UnitEncoder


class Batches:
    def __init__(self, tokenizer):
        self.tokenizer, self.calls = tokenizer, 0

    def encode_batch_fast(self, units, add_special_tokens):
        self.calls += 1
        return self.tokenizer.encode_batch_fast(units, add_special_tokens=add_special_tokens)


def test_ids_in_batches():
    texts = ["One word, two words; three.", "", "  doubled  spaces\n\n and <|endoftext|> ", "é" * 200 + " x" * 50, "\n", "w" * 70 + " tail"] + [f"word{i} und übrig{i}!" for i in range(300)]
    for capacity in (300_000, 20):
        encoder = UnitEncoder(vocabulary("byte_bpe_50k.json"), ids=True, capacity=capacity, batch_bytes=2000)
        whole, encoder.tokenizer = encoder.tokenizer, Batches(encoder.tokenizer)
        for _ in range(2):
            found = encoder.encode(texts)
            assert [list(memoryview(b).cast("I")) for b in found] == [whole.encode(t, add_special_tokens=False).ids for t in texts]
        assert 0 < encoder.tokenizer.calls < 300
        assert all(len(u) <= 64 for u in encoder.young)
