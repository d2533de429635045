"""Plain versions that the operators are held against, and a small table of awkward documents."""

import hashlib
import re
from collections import Counter

import xxhash

SPACE = re.compile(r"[\x20\x09-\x0D]+")
WORD = re.compile(r"[^\x20\x09-\x0D]+")
LAST = 2**63 - 1
PROSE = "the cat and the dog went to the old mill in the valley and it was as quiet as a church "
FRENCH = "le chat et la souris sont dans la maison de la tante une fois de plus et les enfants en rient du matin "

AWKWARD = [
    (1, PROSE * 8, "en", "a"),
    (2, PROSE * 8, "en", "a"),
    (3, PROSE * 8 + "indeed", "en", "b"),
    (4, PROSE.upper() * 8, "en", "b"),
    (5, "", None, "b"),
    (6, None, "en", None),
    (7, "   \t\n ", "en", None),
    (8, "word", "xx", ""),
    (9, "x" * 3000, "en", "c"),
    (10, "\n".join(["same line here"] * 30), "en", "c"),
    (11, FRENCH * 6, "fr", "c"),
    (12, FRENCH * 6, "en", "c"),
    (None, PROSE * 8, "en", "a"),
    (13, "émigré naïve ñandú   日本語 \U0001f600 á " * 20, "es", "d"),
    (13, "émigré naïve ñandú   日本語 \U0001f600 á " * 20, "es", "d"),
    (14, "### $$$ %%% &&& *** ||| <<< >>> " * 40, "en", "d"),
    (15, " ".join(f"w{i}" for i in range(20_000)), "en", "d"),
    (16, "a\tb\n\nc  d\r\ne", "en", "d"),
    (17, "a b c d e", "en", "d"),
    (18, "one two\x00three \x1c\x85 four", "en", "e"),
]
SCHEMA = "doc_id long, text string, lang string, source string"


def awkward(spark, extra=True):
    """The awkward documents, with columns whose names clash with those of the operators."""
    from pyspark.sql import functions as F

    df = spark.createDataFrame(AWKWARD, SCHEMA).repartition(3)
    return df.withColumns({c: F.lit("x") for c in ("size", "words", "body", "kept", "group_size", "fp", "key", "copies", "label")}) if extra else df


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def words(text):
    return WORD.findall(text or "")


def sha(data):
    return hashlib.sha256(data if isinstance(data, bytes) else data.encode()).hexdigest()


def exact_groups(rows):
    bodies = [SPACE.sub(" ", t or "") for _, t in rows]
    groups = {}
    for (i, _), b in zip(rows, bodies, strict=True):
        groups.setdefault(b, []).append(i)
    out = []
    for (i, _), b in zip(rows, bodies, strict=True):
        ids = [x for x in groups[b] if x is not None]
        keep = min(ids) if ids else None
        out.append((i, keep, len(groups[b]), i == keep, sha(b)))
    return out


def base_counts(text):
    text = text or ""
    w = words(text)
    seen = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
    covered = {j for i in range(len(w) - 2) if seen[tuple(w[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
    lines = [x for x in text.split("\n") if WORD.search(x)]
    n = len(w)
    return n, sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(covered), n < 50 or 100 * len(covered) > 50 * n


def fingerprint(text, size):
    lowered = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    w = words(lowered)
    shingles = [" ".join(w[i : i + size]) for i in range(len(w) - size + 1)] or ([" ".join(w)] if w else [])
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def components(fps, ids, most=2):
    """Smallest id reachable over links of at most `most` differing bits; null ids come last."""
    parent = list(range(len(fps)))

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a in range(len(fps)):
        for b in range(a):
            if (fps[a] ^ fps[b]).bit_count() <= most:
                parent[find(a)] = find(b)
    least = {}
    for i, k in enumerate(ids):
        r = find(i)
        if k is not None:
            least[r] = min(least.get(r, k), k)
    return [least.get(find(i)) for i in range(len(fps))]


def similar_components(texts, ids, similarity=0.8, size=5):
    """Components over pairs that share at least so much of their shingles, and the least distance of a pair to that limit."""
    sets = []
    for t in texts:
        w = words(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({" ".join(w[i : i + size]) for i in range(len(w) - size + 1)} or {" ".join(w)})
    parent, close = list(range(len(sets))), 1.0

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            share = len(sets[a] & sets[b]) / len(sets[a] | sets[b])
            close = min(close, abs(share - similarity))
            if share >= similarity:
                parent[find(a)] = find(b)
    least = {}
    for i, k in enumerate(ids):
        if k is not None:
            r = find(i)
            least[r] = min(least.get(r, k), k)
    return [least.get(find(i)) for i in range(len(sets))], close


def repeats(rows):
    first = {}
    for i, t in rows:
        k, b = LAST if i is None else i, (t or "").encode()
        for s in range(len(b) - 49):
            if first.get(b[s : s + 50], LAST + 1) > k:
                first[b[s : s + 50]] = k
    out = []
    for i, t in rows:
        k, b = LAST if i is None else i, (t or "").encode()
        gone = bytearray(len(b))
        for s in range(len(b) - 49):
            if first[b[s : s + 50]] < k:
                gone[s : s + 50] = b"\1" * 50
        spans = sum(1 for j in range(len(b)) if gone[j] and (j == 0 or not gone[j - 1]))
        out.append((i, len(b), sum(gone), spans, sha(bytes(x for x, g in zip(b, gone, strict=True) if not g))))
    return out


def targets(sizes, weights=(1, 2, 3), most=3):
    """Shares by weight, cut at the limit, the excess shared again until none is above. sizes: source to size."""
    order = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    fixed, left, free = {}, sum(sizes.values()), set(order)
    while free:
        total = sum(weight[s] for s in free)
        over = [s for s in free if left * weight[s] > most * sizes[s] * total]
        if not over:
            return fixed | {s: left * weight[s] / total for s in free}
        for s in over:
            fixed[s] = float(most * sizes[s])
            free.discard(s)
        left -= sum(fixed[s] for s in over)
    return fixed


def unit_hash(seed, key):
    return int(hashlib.md5(f"{seed}:{'null' if key is None else key}".encode()).hexdigest()[:13], 16) / 2**52


def ordered(rows):
    return sorted(map(tuple, rows), key=str)
