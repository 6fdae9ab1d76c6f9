"""Plain Python references, written apart from the operators."""

from collections import OrderedDict


def merge(chunks, low, high):
    """chunks: (size, fp) in order. Bounds of the units."""
    ends, at = [], 0
    for size, fp in chunks:
        at += size
        ends.append((at, fp))
    out, start = [], 0
    while start < at:
        if at - start < low:
            cut = at
        else:
            inside = [(fp, -e) for e, fp in ends if start + low <= e <= start + high]
            beyond = [e for e, _ in ends if e >= start + low]
            cut = -max(inside)[1] if inside else beyond[0] if beyond else at
        out.append((start, cut))
        start = cut
    return out


def lru(units, capacity):
    cache, hits = OrderedDict(), []
    for u in units:
        hits.append(u in cache)
        cache[u] = True
        cache.move_to_end(u)
        if len(cache) > capacity:
            cache.popitem(last=False)
    return hits
