"""In-block searches, run inside Python workers on one block's nodes and edges.

``Block`` keeps the block as adjacency lists over sorted node ids, so index order is id order and ties
fall as in the relational engines. ``best_trees`` pops partial trees cheapest first and stops at the
k-th owned answer; ``best_paths`` sums single-keyword shortest distances; ``close`` carries states to
their fixpoint, for the growth baseline.
"""

from __future__ import annotations

from heapq import heapify, heappop, heappush, nsmallest

INF = float("inf")


class Block:
    def __init__(self, nodes, a, b, w, directed: bool = False):
        self.ids = sorted(nodes)
        self.at = {n: i for i, n in enumerate(self.ids)}
        self.next: list[list[tuple[int, int]]] = [[] for _ in self.ids]
        for x, y, c in zip(a, b, w):
            i, j = self.at[x], self.at[y]
            self.next[j].append((i, c))  # relaxation walks arcs backwards, from a keyword to its roots
            if not directed:
                self.next[i].append((j, c))

    def distances(self, sources, limit=INF):
        """(distance, source) per node from the nearest of some nodes; INF and -1 where out of reach."""
        dist, source = [INF] * len(self.ids), [-1] * len(self.ids)
        heap = []
        for s in sources:
            dist[s], source[s] = 0, s
            heap.append((0, s, s))
        heapify(heap)
        while heap:
            d, s, v = heappop(heap)
            if d > dist[v] or s != source[v]:
                continue
            for u, c in self.next[v]:
                e = d + c
                if e <= limit and (e < dist[u] or e == dist[u] and s < source[u]):
                    dist[u], source[u] = e, s
                    heappush(heap, (e, s, u))
        return dist, source

    def best_paths(self, reached, k, owned, bound=INF):
        """reached: (distance, source) lists, one per keyword. Returns [(score, depth, root, sources)]."""
        rows = []
        for v in owned:
            ds = [r[0][v] for r in reached]
            total = sum(ds)
            if total < INF and total <= bound:
                rows.append((total, max(ds), v))
        return [(s, d, v, [(r[0][v], r[1][v]) for r in reached]) for s, d, v in nsmallest(k, rows)]

    def best_trees(self, slots, k, owned, distinct="root", bound=INF):
        """slots: node lists, one per keyword. Returns ([(score, depth, root, edges, matches)], states explored)."""
        full = (1 << len(slots)) - 1
        heap = [(0, 0, v, 1 << s, (0, s)) for s, nodes in enumerate(slots) for v in nodes]
        heapify(heap)
        done: dict[tuple[int, int], tuple[int, int]] = {}
        came: dict[tuple[int, int], tuple] = {}
        masks: dict[int, list[int]] = {}
        out, seen, explored = [], set(), 0
        while heap:
            cost, depth, v, mask, by = heappop(heap)
            if (v, mask) in done:
                continue
            done[v, mask], came[v, mask] = (cost, depth), by
            explored += 1
            if mask == full:
                if v in owned:
                    edges, matches = self.trace(came, v, full, slots)
                    if distinct == "tree":
                        lone = sum(v in e for e in edges) == 1 and v not in [m[1] for m in matches]
                        key = edges or ((v, v),)
                        if not lone and key not in seen:
                            seen.add(key)
                            out.append((cost, depth, v, edges, matches))
                    else:
                        out.append((cost, depth, v, edges, matches))
                    if len(out) == k:
                        break
            else:
                for other in masks.get(v, ()):
                    if not other & mask:
                        c, d = done[v, other]
                        if cost + c <= bound and (v, mask | other) not in done:
                            heappush(heap, (cost + c, max(depth, d), v, mask | other, (2, min(mask, other), max(mask, other))))
                masks.setdefault(v, []).append(mask)
            for u, c in self.next[v]:
                if cost + c <= bound and (u, mask) not in done:
                    heappush(heap, (cost + c, depth + c, u, mask, (1, v)))
        return out, explored

    def trace(self, came, root, full, slots):
        """(sorted edge pairs, [(slot, node)]) of a settled state."""
        edges, matches, todo = set(), [], [(root, full)]
        while todo:
            v, mask = todo.pop()
            by = came[v, mask]
            if by[0] == 0:
                matches.append((by[1], v))
            elif by[0] == 1:
                edges.add((min(v, by[1]), max(v, by[1])))
                todo.append((by[1], mask))
            else:
                todo += [(v, by[1]), (v, by[2])]
        return tuple(sorted(edges)), sorted(matches)

    def close(self, best, fresh, full, merge=True, bound=INF):
        """Carry states to their fixpoint. best: (node, mask) -> (cost, depth), changed in place; returns improved keys."""
        masks: dict[int, set[int]] = {}
        for v, m in best:
            masks.setdefault(v, set()).add(m)
        heap, improved = [], set()

        def offer(cost, depth, v, mask):
            if cost <= bound and (cost, depth) < best.get((v, mask), (INF, INF)):
                best[v, mask] = (cost, depth)
                masks.setdefault(v, set()).add(mask)
                improved.add((v, mask))
                heappush(heap, (cost, depth, v, mask))

        for (v, mask), (cost, depth) in fresh.items():
            offer(cost, depth, v, mask)
        while heap:
            cost, depth, v, mask = heappop(heap)
            if best[v, mask] != (cost, depth):
                continue
            if merge and mask != full:
                for other in list(masks[v]):
                    if not other & mask:
                        c, d = best[v, other]
                        offer(cost + c, max(depth, d), v, mask | other)
            for u, c in self.next[v]:
                offer(cost + c, depth + c, u, mask)
        return improved
