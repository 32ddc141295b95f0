"""Unigram segmentation into pieces: Viterbi over a double-array trie, byte fallback, white-space markers, and decoding.

The pieces are those of a public sentencepiece model file; such a file ranks its pieces, so a piece's log score follows the usual
rank-frequency law, ln(1/(rank + 2)) normalised over the vocabulary. A character that no piece covers is spelt in byte pieces at a
penalty below every piece. Spaces become the marker U+2581, one marker is put in front; a marker that a text itself holds is spelt in
bytes, so decoding restores every text exactly.

No piece holds a marker after another character and none holds a newline, so the best segmentation falls apart at these places; every
distinct unit between them is solved once and kept in a bounded cache. Null text is empty (no pieces). Repeated rows get equal results;
extra columns are ignored or kept; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from array import array

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents, in_batches
from .token_counts import vocabulary

MARK = "▁"
UNITS = re.compile(r"\n| *[^ \n]+| +")
#: Where a unit begins for sure.
START = re.compile(r"\n|(?<! ) ")
#: Long texts are taken in slices of at least so many characters, and ids in slices of so many.
SLICE = 1 << 15
SCHEMA = "doc_id long, n_pieces long, n_bytes_spelt long, score double, ids_crc32 long, restored boolean"


class DoubleArray:
    """A trie over bytes in two arrays: the child of s by byte c is t = base[s] + c + 1 if check[t] == s; base[t] by byte 0 is a leaf."""

    def __init__(self, keys: list[bytes]):
        order = sorted((k, i) for i, k in enumerate(keys))
        self.base, self.check, self.leaf = [0] * 1024, [-1] * 1024, [-1] * 1024
        self.check[0] = 0
        hint, stack = 1, [(0, 0, len(order), 0)]
        while stack:
            state, a, b, depth = stack.pop()
            if a < b and len(order[a][0]) == depth:
                self.leaf[state] = order[a][1]
                a += 1
            spans, i = [], a
            while i < b:
                c, j = order[i][0][depth], i
                while j < b and order[j][0][depth] == c:
                    j += 1
                spans.append((c, i, j))
                i = j
            if not spans:
                continue
            at = begun = max(hint, spans[0][0] + 1)
            while True:
                base = at - spans[0][0] - 1
                self._room(base + 512)
                if self.check[at] < 0 and all(self.check[base + c + 1] < 0 for c, _, _ in spans):
                    break
                at += 1
            if at - begun > 64:  # crowded here: look further on from now
                hint = at - 32
            self.base[state] = base
            for c, i, j in spans:
                self.check[base + c + 1] = state
                stack.append((base + c + 1, i, j, depth + 1))

    def _room(self, n: int) -> None:
        while len(self.check) <= n:
            grow = len(self.check)
            self.base += [0] * grow
            self.check += [-1] * grow
            self.leaf += [-1] * grow


def _plain(ids):
    """ids as a list of plain integers, from a list or an array."""
    return ids if isinstance(ids, list) else ids.tolist()


class Pieces:
    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        names = [model.id_to_piece(i) for i in range(model.get_piece_size())]
        plain = [i for i in range(len(names)) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i))]
        plain = [i for i in plain if MARK not in names[i].lstrip(MARK) and "\n" not in names[i]]
        weight = math.log(sum(1 / (r + 2) for r in range(len(plain))))
        self.spelt = [model.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.ids = plain
        self.scores = [-math.log(r + 2) - weight for r in range(len(plain))]
        self.penalty = min(self.scores) - 10
        self.trie = DoubleArray([names[i].encode() for i in plain])
        self.spelling: list[bytes] = [b""] * len(names)
        for i in plain:
            self.spelling[i] = names[i].replace(MARK, " ").encode()
        for b, i in enumerate(self.spelt):
            self.spelling[i] = bytes([b])

    def best(self, unit: str) -> tuple[list[int], float, int]:
        """Ids, score and number of byte pieces of the best segmentation. Spaces are markers; markers of the text's own are spelt."""
        if MARK not in unit:
            return self._best(unit.replace(" ", MARK).encode("utf-8", "surrogatepass"))
        ids, total, spelt = [], 0.0, 0
        for k, part in enumerate(unit.split(MARK)):
            if k:
                ids, total, spelt = ids + [self.spelt[b] for b in MARK.encode()], total + self.penalty, spelt + len(MARK.encode())
            own, score, n = self._best(part.replace(" ", MARK).encode("utf-8", "surrogatepass"))
            ids, total, spelt = ids + own, total + score, spelt + n
        return ids, total, spelt

    def _best(self, text: bytes) -> tuple[list[int], float, int]:
        base, check, leaf, scores, none = self.trie.base, self.trie.check, self.trie.leaf, self.scores, -math.inf
        n = len(text)
        if n <= SLICE:
            score, begin, piece = [none] * (n + 1), [0] * (n + 1), [-1] * (n + 1)
        else:  # a unit without end: packed rows
            score, begin, piece = array("d", [none]) * (n + 1), array("q", [0]) * (n + 1), array("i", [-1]) * (n + 1)
        score[0] = 0.0
        at = 0
        while at < n:
            lead, here = text[at], score[at]
            end = at + (1 if lead < 0x80 else 2 if lead < 0xE0 else 3 if lead < 0xF0 else 4)
            if here > none:
                state, i, covered = 0, at, False
                while i < n:
                    t = base[state] + text[i] + 1
                    if check[t] != state:
                        break
                    state = t
                    i += 1
                    key = leaf[t]
                    if key >= 0:
                        if i == end:
                            covered = True
                        found = here + scores[key]
                        if found > score[i]:
                            score[i], begin[i], piece[i] = found, at, key
                if not covered and here + self.penalty > score[end]:
                    score[end], begin[end], piece[end] = here + self.penalty, at, -1
            at = end
        ids, at, spelt = [], n, 0
        while at:
            start, key = begin[at], piece[at]
            if key >= 0:
                ids.append(self.ids[key])
            else:
                ids += [self.spelt[b] for b in reversed(text[start:at])]
                spelt += at - start
            at = start
        return ids[::-1], score[n], spelt

    def decode(self, ids) -> str:
        whole = b"".join(b"".join(map(self.spelling.__getitem__, _plain(ids[at : at + SLICE]))) for at in range(0, len(ids), SLICE)).decode("utf-8", "surrogatepass")
        return whole[1:] if whole.startswith(" ") else whole


class _Units(dict):
    """Ids (32-bit bytes), score and byte count of units; a missing one comes from the older half of the cache or is solved."""

    def __init__(self, pieces: Pieces, old: dict):
        self.best, self.before = pieces.best, old

    def __missing__(self, unit: str):
        found = self.before.get(unit)
        if found is None:
            ids, score, spelt = self.best(unit)
            found = (array("I", ids).tobytes(), score, spelt)
        if len(unit) <= 64:
            self[unit] = found
        return found


class Coder:
    """Encodes whole texts unit by unit."""

    def __init__(self, pieces: Pieces, capacity: int = 300_000):
        self.pieces, self.capacity, self.known = pieces, capacity, _Units(pieces, {})

    def encode(self, text: str) -> tuple[bytes, float, int]:
        if not text:
            return b"", 0.0, 0
        if len(self.known) > self.capacity:
            self.known = _Units(self.pieces, dict(self.known))
        if len(text) <= SLICE:
            ids, scores, spelt = zip(*map(self.known.__getitem__, UNITS.findall(" " + text)))
            return b"".join(ids), math.fsum(scores), sum(spelt)
        text, at = " " + text, 0
        whole, weights, bytes_spelt = bytearray(), array("d"), 0
        while at < len(text):
            found = START.search(text, at + SLICE)
            end = found.start() if found else len(text)
            ids, scores, spelt = zip(*map(self.known.__getitem__, UNITS.findall(text, at, end)))
            whole += b"".join(ids)
            weights.extend(scores)
            bytes_spelt += sum(spelt)
            at = end
        return bytes(whole), math.fsum(weights), bytes_spelt


def encode(docs: DataFrame, name: str = "piece_bpe_32k.model") -> DataFrame:
    """doc_id, ids (array of int), n_pieces, restored: whether decoding the ids gives the text back."""
    held = docs.sparkSession.sparkContext.broadcast(Pieces(vocabulary(name)))

    def run(batches):
        import numpy as np
        import pyarrow as pa

        use = Coder(held.value)
        for batch in batches:
            for at in range(0, batch.num_rows, 128):
                part = batch.slice(at, 128)
                texts = part.column("text").to_pylist()
                ids = [np.frombuffer(use.encode(t)[0], "<u4") for t in texts]
                same = [use.pieces.decode(i) == t for i, t in zip(ids, texts)]
                offsets = np.concatenate(([0], np.cumsum([len(i) for i in ids]))).astype(np.int32)
                values = pa.array(np.concatenate(ids).astype(np.int32) if ids else np.empty(0, np.int32))
                columns = [part.column("doc_id"), pa.ListArray.from_arrays(pa.array(offsets), values), pa.array(np.diff(offsets).astype(np.int64)), pa.array(same, pa.bool_())]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "ids", "n_pieces", "restored"])

    return in_batches(documents(docs), run, "doc_id long, ids array<int>, n_pieces long, restored boolean")


def decode(encoded: DataFrame, name: str = "piece_bpe_32k.model") -> DataFrame:
    """doc_id and text from doc_id and ids."""
    held = encoded.sparkSession.sparkContext.broadcast(Pieces(vocabulary(name)))

    def run(batches):
        import pyarrow as pa

        use = held.value
        for batch in batches:
            texts = [use.decode(i) if i is not None else None for i in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], ["doc_id", "text"])

    return in_batches(encoded.select("doc_id", "ids"), run, "doc_id long, text string")


def digest(docs: DataFrame, name: str = "piece_bpe_32k.model") -> DataFrame:
    """doc_id, n_pieces, n_bytes_spelt, score, ids_crc32 (little-endian unsigned 32-bit), restored (the ids decode to the text)."""
    held = docs.sparkSession.sparkContext.broadcast(Pieces(vocabulary(name)))

    def run(batches):
        import zlib

        import numpy as np
        import pyarrow as pa

        use = Coder(held.value)
        for batch in batches:
            rows = []
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()):
                ids, score, spelt = use.encode(text)
                rows.append((doc_id, len(ids) // 4, spelt, score, zlib.crc32(ids), use.pieces.decode(np.frombuffer(ids, "<u4")) == text))
            if rows:
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.bool_())
                yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(zip(*rows), kinds)], ["doc_id", "n_pieces", "n_bytes_spelt", "score", "ids_crc32", "restored"])

    return in_batches(documents(docs), run, SCHEMA)
