"""Quality classifier: random-indexing word vectors pooled per document, and a two-layer network with a calibrated temperature.

Every word has a sparse ternary index vector drawn from its hash. Words are hashed into a table of BUCKETS rows, in which every word of
the corpus has its place (words that share a row share a vector); a row is the normalised sum of its words' neighbours' index vectors
over all texts. The shape of a word (case, digits, symbols; its first 64 characters, six classes) has an index vector as well. A document is the mean of its words' two parts plus a few measures of
repetition and length. The network alone is fitted on a bounded sample of labelled rows (FIT_ROWS rows at most, by hash order), its temperature
on a quarter of that sample which it has not seen. Everything else covers all rows and whole texts.

Null text is scored as empty text. Labelled ids without a document and null labels are skipped; repeated labels count once, ids whose
labels contradict each other are left out, and of a labelled id's several texts the least is learnt from.
Repeated rows get equal scores. Extra columns are ignored (score) or kept (keep_good). An empty table gives an empty result. With no
labelled rows of both kinds to learn from, fitting raises ValueError.
"""

from __future__ import annotations

from operator import eq

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import give_back, in_batches

FIT_ROWS = 6000
BUCKETS = 1 << 16
PARTS = 64
SIZE = 64
WINDOW = 2
SEED = 11


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string")) % 4 == 2


def shape_of(word: str) -> str:
    """Classes of neighbouring characters, runs collapsed: Aa, a, A!, a#, 9, ..."""
    out = ""
    for ch in word[:64]:
        c = "a" if ch.islower() else "A" if ch.isupper() else "9" if ch.isdigit() else "w" if ch.isalpha() else ch if ch < "\x7f" else "~"
        if not out.endswith(c):
            out += c
        if len(out) == 6:
            break
    return out


def index_vectors(names: list[str], size: int, ones: int = 4):
    """Places and signs of the nonzero entries of each name's index vector."""
    import numpy as np
    import xxhash

    h = np.array([[xxhash.xxh64_intdigest(n, seed) for seed in range(ones)] for n in names], np.uint64).reshape(-1, ones)
    return (h % np.uint64(size)).astype(np.int64), np.where(h >> np.uint64(63), 1.0, -1.0)


def bucket_of(word: str) -> int:
    import xxhash

    return xxhash.xxh64_intdigest(word, SEED) % BUCKETS


class Buckets(dict):
    """Word -> bucket, remembered up to a bound."""

    def __missing__(self, word: str) -> int:
        if len(self) > 300_000:
            self.clear()
        found = bucket_of(word)
        if len(word) <= 64:
            self[word] = found
        return found


def context_sums(texts, piece: int = 1 << 17):
    """Per bucket, the summed index vectors of the words up to WINDOW places away, over the texts. Works through pieces of the words."""
    import numpy as np

    places, signs = index_vectors([str(i) for i in range(BUCKETS)], SIZE)
    signs = signs.astype(np.float32)
    sums, bucket = np.zeros(BUCKETS * SIZE, np.float32), Buckets()

    def add(held):
        ids = np.concatenate(held)
        for start in range(0, len(ids), piece):
            for step in range(1, WINDOW + 1):
                a, b = ids[start : start + piece], ids[start + step : start + step + piece]
                a = a[: len(b)]
                both = (a >= 0) & (b >= 0)
                a, b = a[both], b[both]
                for x, y in ((a, b), (b, a)):
                    for one in range(places.shape[1]):
                        np.add.at(sums, x * SIZE + places[y, one], signs[y, one])

    apart, held, n = np.full(WINDOW, -1), [], 0
    for text in texts:
        words = text.split()
        held += [np.fromiter(map(bucket.__getitem__, words), np.int64, len(words)), apart]
        n += len(words)
        if n > piece:
            add(held)
            held, n = [], 0
    add([*held, apart])
    return sums.reshape(BUCKETS, SIZE)


def whole_numbers(sums) -> bytes:
    """Sums of signs, which are whole and mostly small, as compressed byte planes."""
    import numpy as np
    import zstandard

    return zstandard.compress(np.ascontiguousarray(sums).astype("<i4").view(np.uint8).reshape(-1, 4).T.tobytes(), 1)


def numbers_of(data: bytes):
    import numpy as np
    import zstandard

    return np.ascontiguousarray(np.frombuffer(zstandard.decompress(data), np.uint8).reshape(4, -1).T).view("<i4").ravel()


def contexts(docs: DataFrame):
    """The normalised context table of all texts. Each task sums its own rows; their tables meet in PARTS parts, and one whole table
    reaches the driver."""
    import numpy as np

    def run(batches):
        import pyarrow as pa

        sums = context_sums(t or "" for batch in batches for t in batch.column("text").to_pylist())
        for part in range(PARTS):
            if sums[part::PARTS].any():
                yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([whole_numbers(sums[part::PARTS])], pa.binary())], ["part", "sums"])

    def total(table):
        import pyarrow as pa

        out = np.zeros((BUCKETS // PARTS, SIZE))
        for data in table.column("sums"):
            out += numbers_of(data.as_py()).reshape(-1, SIZE)
        found = pa.Table.from_arrays([table.column("part").slice(0, 1), pa.array([out.astype("<f4").tobytes()], pa.binary())], ["part", "sums"])
        give_back()
        return found

    parts = in_batches(docs.select("text"), run, "part int, sums binary")
    found = parts.groupBy("part").applyInArrow(total, "part int, sums binary").collect()  # PARTS rows, the table in all
    table = np.zeros((BUCKETS, SIZE), np.float32)
    for r in found:
        table[r["part"] :: PARTS] = np.frombuffer(r["sums"], "<f4").reshape(-1, SIZE)
    return table / np.maximum(np.linalg.norm(table, axis=1, keepdims=True), 1e-9)


class Vectors:
    """The rows of a word: its bucket's context, and its shape's index vector."""

    def __init__(self, context):
        import numpy as np

        self.context = np.asarray(context, np.float32)
        self.shapes: dict[str, int] = {}
        self.own = np.zeros((0, SIZE), np.float32)
        self.bucket, self.shape = Buckets(), {}

    def shape_row(self, word: str) -> int:
        """The row of a word's shape, made when the shape is first met."""
        import numpy as np

        if len(self.shape) > 300_000:
            self.shape.clear()
        name = shape_of(word)
        found = self.shapes.get(name)
        if found is None:
            found = self.shapes[name] = len(self.shapes)
            if found >= len(self.own):
                self.own = np.concatenate([self.own, np.zeros((max(64, len(self.own)), SIZE), np.float32)])
            (at,), (sign,) = index_vectors([name], SIZE)
            np.add.at(self.own[found], at, sign.astype(np.float32))
        if len(word) <= 64:
            self.shape[word] = found
        return found

    def forget(self) -> None:
        """Drops what is remembered of words, which would outlive the task in its worker."""
        self.bucket.clear()
        self.shapes, self.shape, self.own = {}, {}, self.own[:0]

    def own_mean(self, words: list[str]):
        import numpy as np

        if len(self.shapes) > 20_000:  # rows come from the names' hashes, so they can be forgotten and made again
            self.shapes, self.shape, self.own = {}, {}, self.own[:0]
        known = self.shape.get
        ids = np.fromiter((i if (i := known(w)) is not None else self.shape_row(w) for w in words), np.int64, len(words))
        return self.own[ids].mean(0)

    def pool(self, text: str):
        import numpy as np

        words = text.split()
        n, width = len(words), 2 * SIZE
        out = np.zeros(width + 4)
        if n:
            ids = np.fromiter(map(self.bucket.__getitem__, words), np.int64, n)
            out[:SIZE] = self.context[ids].mean(0)
            out[SIZE:width] = self.own_mean(words)
            lines = text.split("\n")
            out[width:] = sum(map(eq, words, words[1:])) / n, len(set(words)) / n, np.log1p(n), 1 - len(set(lines)) / len(lines)
        return out


class Network:
    """tanh layer, then logistic output; fitted by Adam on class-weighted log loss; then one temperature."""

    def __init__(self, x, y, hidden: int = 32, epochs: int = 150, rate: float = 0.01, decay: float = 1e-4):
        import numpy as np

        rng = np.random.default_rng(SEED)
        self.mean, self.scale = x.mean(0), x.std(0) + 1e-6
        split = rng.permutation(len(x))
        fit, calibrate = split[len(x) // 4 :], split[: len(x) // 4]
        z = (x - self.mean) / self.scale
        d = x.shape[1]
        p = [rng.normal(0, d**-0.5, (d, hidden)), np.zeros(hidden), rng.normal(0, hidden**-0.5, hidden), np.zeros(1)]
        m, v, t = [np.zeros_like(a) for a in p], [np.zeros_like(a) for a in p], 0
        for _ in range(epochs):
            for batch in np.array_split(rng.permutation(fit), max(1, len(fit) // 128)):
                a, target = z[batch], y[batch]
                h = np.tanh(a @ p[0] + p[1])
                error = (1 / (1 + np.exp(-np.clip(h @ p[2] + p[3], -30, 30))) - target) / len(batch)
                back = np.outer(error, p[2]) * (1 - h * h)
                grads = [a.T @ back + decay * p[0], back.sum(0), h.T @ error + decay * p[2], error.sum(keepdims=True)]
                t += 1
                for i, g in enumerate(grads):
                    m[i] = 0.9 * m[i] + 0.1 * g
                    v[i] = 0.999 * v[i] + 0.001 * g * g
                    p[i] = p[i] - rate * (m[i] / (1 - 0.9**t)) / (np.sqrt(v[i] / (1 - 0.999**t)) + 1e-8)
        self.p, self.temperature = p, 1.0
        logits, target = self.logits(x[calibrate]), y[calibrate]
        losses = [(np.logaddexp(0, -np.where(target > 0, logits, -logits) / c).mean(), c) for c in np.geomspace(0.25, 8, 41)] if len(target) else [(0, 1.0)]
        self.temperature = min(losses)[1]

    def logits(self, x):
        import numpy as np

        p = self.p
        return np.tanh((x - self.mean) / self.scale @ p[0] + p[1]) @ p[2] + p[3]

    def probability(self, x):
        import numpy as np

        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -60, 60)))


class Model:
    def __init__(self, texts: list[str], labels: list[int], context):
        import numpy as np

        if len(set(labels)) < 2:
            raise ValueError("labelled rows of both kinds are needed")
        self.vectors = Vectors(context)
        self.network = Network(np.array([self.vectors.pool(t) for t in texts]), np.array(labels, float))

    def scores(self, texts: list[str]):
        import numpy as np

        return self.network.probability(np.array([self.vectors.pool(t) for t in texts])) if texts else np.zeros(0)


def fit(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS) -> Model:
    """Learns from at most `rows` labelled documents that are not held out, those of the smallest hashes; word vectors from all texts."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), "quality").where(F.col("quality").isin(0, 1) & ~held_out(F.col("doc_id")))
    agreed = known.groupBy("doc_id").agg(F.min("quality").alias("quality"), F.max("quality").alias("high")).where("quality = high").drop("high")
    chosen = agreed.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    sample = texts.join(F.broadcast(chosen), "doc_id").groupBy("doc_id").agg(F.min("text").alias("text"), F.first("quality").alias("quality")).orderBy("doc_id").collect()  # FIT_ROWS texts at most
    return Model([r["text"] for r in sample], [r["quality"] for r in sample], contexts(docs) if len({r["quality"] for r in sample}) > 1 else None)


def score(docs: DataFrame, labels: DataFrame, threshold: float = 0.7) -> DataFrame:
    """doc_id, held_out, score, predicted."""
    held = docs.sparkSession.sparkContext.broadcast(fit(docs, labels))

    def run(batches):
        import pyarrow as pa

        model = held.value
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(model.scores(batch.column("text").to_pylist()), pa.float64())], ["doc_id", "score"])
        model.vectors.forget()

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    out = in_batches(texts, run, "doc_id long, score double")
    return out.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.7) -> DataFrame:
    """docs without the rows that the classifier rejects, with all their columns."""
    held = docs.sparkSession.sparkContext.broadcast(fit(docs, labels))

    def run(batches):
        import pyarrow as pa

        model = held.value
        for batch in batches:
            scores = model.scores([t or "" for t in batch.column("text").to_pylist()])
            yield batch.filter(pa.array(scores >= threshold, pa.bool_()))
        model.vectors.forget()

    return in_batches(docs, run, docs.schema)
