"""Plain reimplementations that the operators are held against."""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import xxhash

WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def warc(pages):
    first = {}
    for page_id, html in pages:
        body = (html or "").encode()
        if page_id is not None and (body not in first or page_id < first[body]):
            first[body] = page_id
    out = []
    for page_id, html in pages:
        body = (html or "").encode()
        own = first.get(body) == page_id
        out.append((page_id, len(body), base64.b32encode(hashlib.sha1(body).digest()).decode(), "response" if own else "revisit", None if own else first.get(body)))
    return out


def token_rows(docs, path, end_id):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    at, out = 0, []
    for doc_id, text in sorted(docs, key=lambda r: r[0]):
        ids = [*t.encode(text or "", add_special_tokens=False).ids, end_id]
        out.append((doc_id, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    return out


def simhash(text, width=4):
    words = WORD.findall((text or "").encode().lower())
    shingles = [b" ".join(words[i : i + width]) for i in range(len(words) - width + 1)] or ([b" ".join(words)] if words else [])
    hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes))


def simhash_components(docs, width=4, max_diff=4):
    fps = {d: simhash(t, width) for d, t in docs}
    ids = sorted(fps)
    codes = np.array([fps[d] for d in ids], np.uint64)
    parent = list(range(len(ids)))

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for i in range(len(ids)):
        for j in np.flatnonzero(np.bitwise_count(codes[i + 1 :] ^ codes[i]) <= max_diff):
            a, b = find(i), find(i + 1 + int(j))
            parent[max(a, b)] = min(a, b)
    return [(d, f"{fps[d]:016x}", ids[find(i)]) for i, d in enumerate(ids)]


def one_per_alike_group(docs):
    """doc_ids left when each group alike in five-word shingles keeps its smallest: all
    pairs compared by their shingles alone."""
    words = {d: tuple(WORD.findall((t or "").encode().lower())) for d, t in docs}
    left = sorted({w: d for d, w in sorted(words.items(), reverse=True)}.values())
    grams = {d: {w[i : i + 5] for i in range(max(1, len(w) - 4))} if (w := words[d]) else set() for d in left}
    root = {d: d for d in left}
    for i, a in enumerate(left):
        for b in left[i + 1 :]:
            if root[a] != root[b] and len(grams[a] & grams[b]) >= 0.8 * len(grams[a] | grams[b]):
                x, y = root[a], root[b]
                root = {d: min(x, y) if r in (x, y) else r for d, r in root.items()}
    return [d for d in left if root[d] == d]


def nearest(rows, k=20):
    good = [(i, np.array(v, float)) for i, v in rows if i is not None and v is not None and len(v) and all(x is not None for x in v) and np.isfinite(np.array(v, float)).all() and np.array(v, float).any()]
    ids = np.array([i for i, _ in good])
    x = np.stack([v for _, v in good])
    out = {}
    for i, v in good:
        if i % 20 == 0:
            s = x @ v
            order = sorted((-s[j], ids[j]) for j in range(len(ids)) if ids[j] != i)[:k]
            out[i] = [int(b) for _, b in order]
    return out


def repeats(docs, size=200):
    counts = Counter()
    bodies = [(d, (t or "").encode()) for d, t in docs]
    for _, b in bodies:
        for s in range(len(b) - size + 1):
            counts[hash(b[s : s + size])] += 1
    out = []
    for d, b in bodies:
        gone = np.zeros(len(b) + 1, bool)
        for s in range(len(b) - size + 1):
            if counts[hash(b[s : s + size])] > 1:
                gone[s : s + size] = True
        n_spans = int((gone[1:] & ~gone[:-1]).sum() + gone[0])
        kept = bytes(x for x, g in zip(b, gone, strict=False) if not g)
        out.append((d, len(b), int(gone.sum()), n_spans, hashlib.sha256(kept).hexdigest()))
    return out


def coverage(doc, item, min_match=5):
    """Greedy string tiling by scanning all pairs of positions in every round."""
    a, b = re.findall(r"\w+", (item or "").lower()), re.findall(r"\w+", (doc or "").lower())
    width = min(min_match, len(a))
    if not a or len(b) < width:
        return 0.0
    number = {w: k for k, w in enumerate(dict.fromkeys(a))}
    x, y = np.array([number[w] for w in a]), np.array([number.get(w, -1) for w in b])
    free_a, free_b = np.ones(len(a), bool), np.ones(len(b), bool)
    while True:
        run, best = np.zeros(len(b) + 1, int), (width - 1, 0, 0)
        for i in range(len(a) - 1, -1, -1):  # run[j]: common free tokens from (i, j) on
            run = np.append(np.where((y == x[i]) & free_b & free_a[i], run[1:] + 1, 0), 0)
            j = int(run.argmax())
            if run[j] >= best[0] and run[j] >= width:
                best = (int(run[j]), i, j)
        n, i, j = best
        if n < width:
            return float(1 - free_a.mean())
        free_a[i : i + n] = False
        free_b[j : j + n] = False
