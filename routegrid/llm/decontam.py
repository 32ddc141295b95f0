"""Benchmark decontamination by a generalised suffix automaton over the words of all benchmark items.

The automaton has one state per set of end places of item substrings. A document's words walk it; wherever the longest match reaches
the window length, the window that ends there is a substring of some item, and its words are hit. Items shorter than the window count
when they occur whole. Only stretches of words that all occur in items are walked. The automaton is built on the driver from the
benchmark and broadcast. A benchmark above a bound is dealt into shards: one automaton each, one pass over the documents each, which
adds its hit ranges and items to those of the passes before. A single item is never split, however long.

Documents over the limit are removed; from those that stay, all hit spans are cut (first to last character of the words; what stands
between words stays), and again where the words on both sides of a cut make a hit together.

Null text has no words. Items without words, null texts and an empty benchmark contaminate nothing. An item without an id counts as
one named "null". Repeated rows and repeated items are each counted; extra columns are ignored (judge) or kept (remove).
"""

from __future__ import annotations

import re
from array import array
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, StringType, StructType

from .common import in_batches, written

SCHEMA = "n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"
#: Words are runs of ASCII letters and digits and of all characters beyond ASCII; A-Z count as a-z.
WORD_BYTES = bytes((c | 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32) for c in range(256))
WORD = re.compile(rb"[^ ]+")
WINDOW = 13
#: Most bytes of benchmark text in one automaton. While it is built, the driver was measured to hold some 370 bytes a byte of text, so this
#: bound stands for about 0.75 GB there; packed, as the workers hold it, it takes far less. A larger benchmark takes more passes.
MOST_BYTES = 2 << 20
#: What a pass over the documents hands to the next: places of hit ranges as pairs of 64-bit numbers, names of items.
CARRIED = ("hit_ranges_", "hit_names_")


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(WORD_BYTES).split() if text else []


class Automaton:
    """Generalised suffix automaton of token sequences. delta: dict per state; link, depth: suffix link and longest length."""

    def __init__(self, items: list[tuple[str, list[bytes]]], window: int = WINDOW):
        self.window = window
        self.ids: dict[bytes, int] = {}
        for _, words in items:
            for w in words:
                self.ids.setdefault(w, len(self.ids) + 1)
        self.delta, self.link, self.depth = [{}], [-1], [0]
        ends: list[tuple[int, int]] = []  # state that an item's prefix ends in, item
        whole: list[tuple[list[int], int]] = []
        self.names = [name for name, _ in items]
        self.least = window
        for item, (_, words) in enumerate(items):
            sequence, last = [self.ids[w] for w in words], 0
            if 0 < len(sequence) < window:
                whole.append((sequence, item))
                self.least = min(self.least, len(sequence))
            for token in sequence:
                last = self._extend(last, token)
                ends.append((last, item))
        holders: list[set[int]] = [set() for _ in self.delta]
        for state, item in ends:
            holders[state].add(item)
        for state in sorted(range(1, len(self.delta)), key=self.depth.__getitem__, reverse=True):
            if self.depth[state] > window and self.depth[self.link[state]] >= window:
                holders[self.link[state]] |= holders[state]
        #: Items in which the window-long suffix of a state's strings occurs; states whose strings are shorter have none.
        self.items: dict[int, frozenset[int]] = {}
        for state in range(1, len(self.delta)):
            if self.depth[self.link[state]] < window <= self.depth[state]:
                self.items[state] = frozenset(holders[state])
        #: For every state, short items that are a suffix of its longest string: length, item.
        short: dict[int, list[tuple[int, int]]] = {}
        for sequence, item in whole:
            state = 0
            for token in sequence:
                state = self.delta[state][token]
            short.setdefault(state, []).append((len(sequence), item))
        self.short: list[list[tuple[int, int]]] = [[] for _ in self.delta]
        for state in sorted(range(1, len(self.delta)), key=self.depth.__getitem__):
            self.short[state] = short.get(state, []) + self.short[self.link[state]]
        for state in range(1, len(self.delta)):  # the window state above each longer one
            if state not in self.items and self.depth[state] >= window:
                up = state
                while self.depth[self.link[up]] >= window:
                    up = self.link[up]
                self.items[state] = frozenset(holders[up])
        self._pack()

    def _pack(self) -> None:
        """Turns what building needed into arrays: most states have one way on, and many share the items they stand for. Only states with
        several ways keep a dict."""
        n = len(self.delta)
        self.link, self.depth = array("i", self.link), array("i", self.depth)
        self.one_token, self.one_next, self.many = array("i", [-1]) * n, array("i", [0]) * n, {}
        for state, ways in enumerate(self.delta):
            if len(ways) == 1:
                ((self.one_token[state], self.one_next[state]),) = ways.items()
            elif ways:
                self.many[state] = ways
        known: dict[frozenset[int], int] = {}
        self.set_of = array("i", [-1]) * n
        for state, items in self.items.items():
            self.set_of[state] = known.setdefault(items, len(known))
        self.sets = list(known)
        self.short = {state: tuple(found) for state, found in enumerate(self.short) if found}
        del self.delta, self.items

    def _new(self, depth: int, delta: dict, link: int) -> int:
        self.delta.append(delta)
        self.link.append(link)
        self.depth.append(depth)
        return len(self.delta) - 1

    def _split(self, p: int, token: int) -> int:
        """The state of p's longest string plus the token, cloned off where a longer one holds it."""
        q = self.delta[p][token]
        if self.depth[q] == self.depth[p] + 1:
            return q
        clone = self._new(self.depth[p] + 1, dict(self.delta[q]), self.link[q])
        self.link[q] = clone
        while p >= 0 and self.delta[p].get(token) == q:
            self.delta[p][token] = clone
            p = self.link[p]
        return clone

    def _extend(self, last: int, token: int) -> int:
        if token in self.delta[last]:
            return self._split(last, token)
        state, p = self._new(self.depth[last] + 1, {}, 0), last
        while p >= 0 and token not in self.delta[p]:
            self.delta[p][token] = state
            p = self.link[p]
        self.link[state] = self._split(p, token) if p >= 0 else 0
        return state

    def walk(self, tokens: list[int]) -> tuple[list[tuple[int, int]], set[int]]:
        """Hit ranges and the items that occur."""
        link, depth, window, one_token, one_next, many, short = self.link, self.depth, self.window, self.one_token, self.one_next, self.many, self.short
        state, length, ranges, items, held = 0, 0, [], set(), -1
        for i, token in enumerate(tokens):
            while True:
                if one_token[state] == token:
                    after = one_next[state]
                    break
                after = many[state].get(token, 0) if state in many else 0
                if after or not state:
                    break
                state = link[state]
                length = depth[state]
            state, length = after, length + 1 if after else 0
            if length >= window:
                ranges.append((i + 1 - window, i + 1))
                if self.set_of[state] != held:
                    held = self.set_of[state]
                    items |= self.sets[held]
            if state in short:
                for n, item in short[state]:
                    if n <= length:
                        ranges.append((i + 1 - n, i + 1))
                        items.add(item)
        return ranges, items

    def hits(self, words: list[bytes]):
        """The hit word ranges (merged) and items of a document."""
        import numpy as np

        if len(words) < self.least or not self.ids:
            return [], set()
        ids = np.fromiter(map(self.ids.get, words, [0] * len(words)), np.int64, len(words))
        edges = np.flatnonzero(np.diff(np.concatenate(([0], ids > 0, [0])).astype(np.int8)))
        merged: list[list[int]] = []
        items: set[int] = set()
        for a, b in edges.reshape(-1, 2):
            if b - a >= self.least:
                ranges, found = self.walk(ids[a:b].tolist())
                items |= found
                for x, y in sorted(ranges):
                    if merged and a + x <= merged[-1][1]:
                        merged[-1][1] = max(merged[-1][1], int(a + y))
                    else:
                        merged.append([int(a + x), int(a + y)])
        return merged, items


def places(text: bytes, ranges: list) -> list[tuple[int, int]]:
    """First and last byte (exclusive) of each range of words."""
    words = [m.span() for m in WORD.finditer(text.translate(WORD_BYTES))] if ranges else []
    return [(words[a][0], words[b - 1][1]) for a, b in ranges]


def spans_of(text: bytes, ranges: list) -> str:
    """start:end of each range in characters, comma-joined."""
    out, at, chars = [], 0, 0
    for a, b in places(text, ranges):
        start = chars + len(text[at:a].decode())
        at, chars = b, start + len(text[a:b].decode())
        out.append(f"{start}:{chars}")
    return ",".join(out)


def without(text: bytes, ranges: list) -> bytes:
    out, at = [], 0
    for a, b in places(text, ranges):
        out.append(text[at:a])
        at = b
    return b"".join([*out, text[at:]])


def merged(ranges: list) -> list:
    out: list[list[int]] = []
    for a, b in sorted(ranges):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


def shards(benchmark: DataFrame, most_bytes: int = MOST_BYTES) -> list[DataFrame]:
    """The items in parts of about most_bytes of text at most; copies of an item stay together."""
    size = benchmark.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")).alias("item_id"), "text")
    n = 1 if size <= most_bytes else -(-2 * size // most_bytes)
    return [items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == i) for i in range(n)]


def automaton(items: DataFrame, window: int = WINDOW) -> Automaton:
    return Automaton([(r[0], words_of((r[1] or "").encode())) for r in items.collect()], window)


def _walk(docs: DataFrame, parts: list[DataFrame], window: int, finish: Callable, schema) -> DataFrame:
    """docs through the automata of all parts, one pass each; finish(batch, texts, words, hits, automaton) makes the result."""
    for i, part in enumerate(parts):
        held, last = docs.sparkSession.sparkContext.broadcast(automaton(part, window)), i + 1 == len(parts)
        docs = in_batches(docs, _pass(held, i == 0, finish if last else None), schema if last else _carrying(docs.schema))
        if not last:
            docs = written(docs, "decontam-pass")
            held.unpersist()
    return docs


def _carrying(schema: StructType) -> StructType:
    fields = [f for f in schema.fields if f.name not in CARRIED]
    return StructType(fields).add(CARRIED[0], "binary").add(CARRIED[1], ArrayType(StringType()))


def _pass(held, first: bool, finish: Callable | None) -> Callable:
    def run(batches):
        import numpy as np
        import pyarrow as pa

        found = held.value
        for batch in batches:
            texts = batch.column("text").cast(pa.binary()).to_pylist()
            words = [words_of(t) for t in texts]
            hits = [(ranges, [found.names[i] for i in items]) for ranges, items in map(found.hits, words)]
            if not first:
                before = zip(batch.column(CARRIED[0]).to_pylist(), batch.column(CARRIED[1]).to_pylist())
                hits = [(merged(ranges + np.frombuffer(old, "<i8").reshape(-1, 2).tolist()), names + others) for (ranges, names), (old, others) in zip(hits, before)]
                batch = batch.select([n for n in batch.schema.names if n not in CARRIED])
            if finish:
                yield finish(batch, texts, words, hits, found)
            else:
                more = [pa.array([np.array(r, "<i8").tobytes() for r, _ in hits], pa.binary()), pa.array([n for _, n in hits], pa.list_(pa.string()))]
                yield pa.RecordBatch.from_arrays([*batch.columns, *more], [*batch.schema.names, *CARRIED])

    return run


def judge(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, share: int = 20, spans: bool = False, most_bytes: int = MOST_BYTES) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated (n_hit > 0 and share * n_hit >= n_words); on demand spans, the hit
    places of the text as start:end in characters, comma-joined."""

    def finish(batch, texts, words, hits, found):
        import hashlib

        import pyarrow as pa

        rows = []
        for text, own, (ranges, names) in zip(texts, words, hits):
            hit = sum(b - a for a, b in ranges)
            rows.append((len(own), hit, len(names), hashlib.sha256(",".join(sorted(names)).encode()).hexdigest(), hit > 0 and share * hit >= len(own), spans_of(text or b"", ranges) if spans else ""))
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.bool_(), pa.string())
        columns = [pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)][: 6 if spans else 5]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), *columns], ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated", "spans"][: len(columns) + 1])

    schema = "doc_id long, " + SCHEMA + (", spans string" if spans else "")
    return _walk(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), shards(benchmark, most_bytes), window, finish, schema)


def remove(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, share: int = 20, most_bytes: int = MOST_BYTES) -> DataFrame:
    """docs without its contaminated rows, and the others without their hit spans (n_chars, where there, follows); rows without hits,
    null texts included, stay as they are with all their columns."""

    def cut(drop: bool) -> Callable:
        def finish(batch, texts, words, hits, found):
            import pyarrow as pa

            keep, changed = [], {}
            for i, (text, own, (ranges, _)) in enumerate(zip(texts, words, hits)):
                hit = sum(b - a for a, b in ranges)
                keep.append(not (drop and hit > 0 and share * hit >= len(own)))
                if hit and keep[-1]:
                    while ranges:
                        text = without(text, ranges)
                        ranges = found.hits(words_of(text))[0]
                    changed[i] = text.decode()
            if changed:
                columns = {n: batch.column(n) for n in batch.schema.names}
                new = {"text": changed, "n_chars": {i: len(t) for i, t in changed.items()}}
                for n in new.keys() & columns.keys():
                    columns[n] = pa.array([new[n].get(i, v) for i, v in enumerate(columns[n].to_pylist())], columns[n].type)
                batch = pa.RecordBatch.from_arrays(list(columns.values()), schema=batch.schema)
            return batch.filter(pa.array(keep, pa.bool_()))

        return finish

    parts = shards(benchmark, most_bytes)
    out = _walk(docs, parts, window, cut(True), docs.schema)
    while len(parts) > 1:  # a cut may join words that another part's items hold
        out = written(out, "decontam-cut")
        if judge(out, benchmark, window, most_bytes=most_bytes).where("n_hit > 0").isEmpty():
            break
        out = _walk(out, parts, window, cut(False), docs.schema)
    return out
