import hashlib
import math
from collections import Counter


def brute_counts(rows, temperature=0.5, seed=17):
    n = Counter(r.source for r in rows)
    total = sum(c**temperature for c in n.values())
    out = Counter()
    for r in rows:
        rate = len(rows) * n[r.source] ** temperature / total / n[r.source]
        u = int(hashlib.md5(f"{seed}:{r.doc_id}".encode()).hexdigest()[:13], 16) / 2**52
        p = c = math.exp(-rate)
        k = 0
        while c <= u:
            k += 1
            p *= rate / k
            c += p
        if k:
            out[r.doc_id] += k
    return out
