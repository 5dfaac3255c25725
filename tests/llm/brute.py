"""Plain reference versions of the operators, in pure Python over lists of rows."""

from __future__ import annotations

import hashlib
import re
import zlib
from collections import Counter, defaultdict

SPACE_WORD = re.compile(r"[^\x20\x09-\x0D]+")
ALNUM_WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def sha(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()


def repeated(docs, window=35):
    words = [SPACE_WORD.findall(t or "") for _, t in docs]
    seen = Counter(tuple(w[i : i + window]) for w in words for i in range(len(w) - window + 1))
    out = []
    for (doc, _), w in zip(docs, words):
        gone = [False] * len(w)
        for i in range(len(w) - window + 1):
            if seen[tuple(w[i : i + window])] > 1:
                gone[i : i + window] = [True] * window
        out.append((doc, len(w), sum(gone), sha(" ".join(x for x, g in zip(w, gone) if not g))))
    return out


def exact(docs):
    groups = defaultdict(list)
    for doc, text in docs:
        groups[text or ""].append(doc)
    return [(doc, max(g := groups[text or ""]), len(g), doc == max(g), sha(text or "")) for doc, text in docs]


def contaminated(docs, items, window=13):
    wanted = defaultdict(set)
    for item, text in items:
        w = ALNUM_WORD.findall((text or "").translate(LOWER))
        for i in range(max(0, len(w) - window + 1)) if len(w) >= window else range(bool(w)):
            wanted[tuple(w[i : i + window])].add(str(item))
    sizes = {len(k) for k in wanted}
    out = []
    for doc, text in docs:
        w = ALNUM_WORD.findall((text or "").translate(LOWER))
        hit, found = [False] * len(w), set()
        for n in sizes:
            for i in range(len(w) - n + 1):
                if own := wanted.get(tuple(w[i : i + n])):
                    hit[i : i + n] = [True] * n
                    found |= own
        n = sum(hit)
        out.append((doc, len(w), n, len(found), sha(",".join(sorted(found))), n > 0 and 20 * n >= len(w)))
    return out


def near(docs, k=5):
    sets = {}
    for doc, text in docs:
        w = SPACE_WORD.findall((text or "").translate(LOWER))
        sets[doc] = {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())
    parent = {d: d for d in sets}

    def root(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    holders = defaultdict(list)
    for doc, s in sets.items():
        for x in s:
            holders[x].append(doc)
    for doc, s in sets.items():
        for other, common in Counter(o for x in s for o in holders[x] if o < doc).items():
            if 100 * common >= 75 * (len(s) + len(sets[other]) - common):
                a, b = root(doc), root(other)
                parent[max(a, b)] = min(a, b)
    return [(doc, len(s), root(doc), root(doc) == doc) for doc, s in sets.items()]


def token_files(docs, tokenizer):
    out, start = [], 0
    for doc, text in sorted(docs, key=lambda r: r[0]):
        ids = [*tokenizer.encode(text or "", add_special_tokens=False).ids, 1]
        out.append((doc, start, len(ids), zlib.crc32(b"".join(i.to_bytes(4, "little") for i in ids))))
        start += len(ids)
    return out


def token_counts(docs, tokenizer):
    counts = [(doc, len((text or "").encode()), len(tokenizer.encode(text or "", add_special_tokens=False).ids)) for doc, text in docs]
    return [(*row, row[2] > 2048) for row in counts]


def byte_ids(docs, encoding):
    out = []
    for doc, text in docs:
        ids = encoding.encode_ordinary(text or "")
        out.append((doc, len(ids), sha(" ".join(map(str, ids))), sha(text or "")))
    return out
