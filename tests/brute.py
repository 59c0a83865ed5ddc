"""Plain backtracking: every approximate match of a pattern, for comparison with the engine."""


def mappings(p, theta, labels, edges, connected=True):
    """{mapping: absent edges}; labels {id: label}, edges {(src, dst): edge label} (both ways if undirected)."""
    out = {}
    by = {}
    for v, x in labels.items():
        by.setdefault(x, []).append(v)
    near = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)

    def absent(m):
        return [e for e, (a, b, x) in enumerate(p.edges) if a < len(m) and b < len(m) and not ((m[a], m[b]) in edges and edges[m[a], m[b]] == x)]

    def place(m):
        gone = absent(m)
        if len(gone) > theta:
            return
        if len(m) == p.n:
            mask = p.full & ~sum(1 << e for e in gone)
            if not connected or p.is_connected(mask):
                out[m] = len(gone)
            return
        for w in by.get(p.labels[len(m)], ()):
            if w not in m:
                place((*m, w))

    place(())
    return out
