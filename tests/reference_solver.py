"""A plain label search for small graphs: enumerates nodes by cost, one destination, no batching."""

from __future__ import annotations

import heapq


def shortest(edges, dst):
    """edges: (v, w, as_v, as_w, us, kind, ecls), no policy tables. Returns node -> (cls, hops, exit, pending)."""
    into = {}
    for v, w, av, aw, us, kind, ecls in edges:
        into.setdefault(w, []).append((v, us, kind, ecls))
    done, heap = {}, [((0, 0, 0, 0), 0, (dst,))]
    while heap:
        cost, lat, path = heapq.heappop(heap)
        if path[0] in done:
            continue
        done[path[0]] = cost
        cls, hops, exit_us, pending = cost
        for v, us, kind, ecls in into.get(path[0], ()):
            c = max(cls, ecls)
            new = (c, hops, exit_us + us, pending) if kind == 0 else (c, hops, exit_us + us, pending + 1) if kind == 1 else (c, hops + pending + 1, 0, 0)
            if v not in done:
                heapq.heappush(heap, (new, lat + us, (v, *path)))
    return done
