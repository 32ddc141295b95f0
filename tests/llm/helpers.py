"""Brute-force versions, straight from the definitions, in plain Python."""

import hashlib
import re

SF = "/root/testdata/sf0.001"
COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


def frame(spark, texts, start=0, **extra):
    rows = [(None if t == "NULL-ID" else i + start, None if t == "NULL-ID" else t, "en", f"src{i % 7}", len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, COLUMNS)


def docs_of(spark, sf=SF):
    return spark.read.parquet(f"{sf}/documents.parquet")


def rows_of(df):
    return {r["doc_id"]: r for r in df.collect()}


def digest(spans, kinds):
    found = sorted((a, kinds.index(k), b, k) for k, a, b in spans)
    return hashlib.sha256(",".join(f"{k}:{a}:{b}" for a, _, b, k in found).encode()).hexdigest()


def luhn(digits):
    total = 0
    for i, d in enumerate(reversed(digits)):
        d = int(d) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def personal(text):
    out = []
    for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text):
        out.append(("email", *m.span()))
    for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text):
        if all(int(x) <= 255 for x in m[0].split(".")):
            out.append(("ip", *m.span()))
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub("[^0-9]", "", m[0])
        if 12 <= len(d) <= 19 and luhn(d):
            out.append(("card", *m.span()))
    for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text):
        if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15:
            out.append(("phone", *m.span()))
    return out


def secrets(text):
    out = []
    for m in re.finditer(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text, re.ASCII):
        if len(m[2]) >= 6:
            out.append(("assign", *m.span()))
    out += [("access", *m.span()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    out += [("hex", *m.span()) for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 24]
    return out


def ascii_lower(text):
    return re.sub("[A-Z]", lambda m: m[0].lower(), text)


def contamination(texts, items, window=13):
    pattern = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")
    grams = {}
    for name, text in items:
        words = pattern.findall(ascii_lower(text or ""))
        n = min(window, len(words))
        for i in range(len(words) - n + 1 if n else 0):
            grams.setdefault(tuple(words[i : i + n]), set()).add(str(name))
    out = []
    for text in texts:
        words, hit, found = pattern.findall(ascii_lower(text or "")), set(), set()
        for n in {len(g) for g in grams}:
            for i in range(len(words) - n + 1):
                if names := grams.get(tuple(words[i : i + n])):
                    hit |= set(range(i, i + n))
                    found |= names
        sha = hashlib.sha256(",".join(sorted(found)).encode()).hexdigest()
        out.append((len(words), len(hit), len(found), sha, bool(hit) and 20 * len(hit) >= len(words)))
    return out


def shingles(text):
    words = [w for w in re.split("[\x20\x09-\x0d]+", ascii_lower(text or "")) if w]
    if len(words) < 5:
        return {tuple(words)} if words else set()
    return {tuple(words[i : i + 5]) for i in range(len(words) - 4)}


def components(docs):
    """docs: id -> text. Per id: set size, smallest id reachable by links."""
    sets = {i: shingles(t) for i, t in docs.items()}
    parent = {i: i for i in sets}

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                parent[y] = x
    return {i: (len(sets[i]), find(i)) for i in ids}
