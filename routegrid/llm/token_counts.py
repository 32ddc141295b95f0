"""Token counts per document: batch encoding in Arrow functions that return lengths only.

Null text counts as empty (0 bytes, 0 tokens). Repeated rows are counted each for itself; extra columns are ignored; an empty table
gives an empty result. Batches are balanced by bytes inside the function; long texts are split at boundaries that cannot change the ids,
where the vocabulary is a byte-level BPE whose cuts are known to be safe (what its file declares decides). Other vocabularies take whole
texts, in batches balanced by bytes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame

from .common import by_bytes, documents

SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean"


def vocabulary(name: str) -> str:
    from routegrid import _tokenizer_assets

    return name if "/" in name else _tokenizer_assets.path(name)


def _piece_counts(path: str):
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    return lambda texts: [len(x) for x in model.encode(texts, num_threads=1)]


def _whole_counts(path: str):
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(path)
    whole.no_truncation()
    whole.no_padding()
    return lambda texts: [len(e) for e in whole.encode_batch_fast(texts, add_special_tokens=False)]


def _balanced(counts, texts: list[str], most: int = 1 << 20) -> list[int]:
    return [n for a, b in by_bytes([len(t) for t in texts], most) for n in counts(texts[a:b])]


def is_byte_level(path: str) -> bool:
    """Whether the file declares the plain byte-level BPE whose pre-tokenizer the safe boundaries are known for."""
    import json

    with open(path, encoding="utf-8") as file:
        told = json.load(file)
    before = told.get("pre_tokenizer") or {}
    return told.get("normalizer") is None and told["model"].get("type", "BPE") == "BPE" and before.get("type") == "ByteLevel" and before.get("use_regex", True) and not before.get("add_prefix_space")


def count_tokens(docs: DataFrame, name: str = "byte_bpe_50k.json", limit: int = 1024) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit as the library of the vocabulary file counts them, without special tokens added."""

    def count(batches):
        import pyarrow as pa

        from .units import encoder

        path = vocabulary(name)
        if not path.endswith(".model") and is_byte_level(path):
            counts = encoder(path, ids=False).encode
        else:
            library = _piece_counts(path) if path.endswith(".model") else _whole_counts(path)
            counts = lambda texts: _balanced(library, texts)
        for batch in batches:
            texts = batch.column("text")
            n = pa.array(counts(texts.to_pylist()), pa.int64())
            size = pa.compute.binary_length(texts).cast(pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), size, n, pa.compute.greater(n, limit)], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return documents(docs).mapInArrow(count, SCHEMA)
