"""Plain-Python partition refinement and splitting, for comparison only."""


def partition(nodes, edges, rounds=None, start=None):
    """oid -> block (smallest oid): rounds of (key, set of parents' blocks); to the fixpoint if rounds is None."""
    key = dict(nodes) if start is None else dict(start)
    par = {v: set() for v in nodes}
    for u, v in edges:
        par[v].add(u)

    def named(group):
        least = {}
        for v in sorted(group):
            least.setdefault(group[v], v)
        return {v: least[group[v]] for v in group}

    now, i = named(key), 0
    while rounds is None or i < rounds:
        after = named({v: (key[v], frozenset(now[u] for u in par[v])) for v in nodes})
        i += 1
        if rounds is None and len(set(after.values())) == len(set(now.values())):
            return after
        now = after
    return now


def stable(nodes, edges, block):
    par = {v: set() for v in nodes}
    for u, v in edges:
        par[v].add(block[u])
    seen = {}
    return all(seen.setdefault(block[v], (nodes[v], par[v])) == (nodes[v], par[v]) for v in nodes)


def minimal(nodes, edges, block):
    par = {v: set() for v in nodes}
    for u, v in edges:
        par[v].add(block[u])
    keys = {block[v]: (nodes[v], frozenset(par[v])) for v in nodes}
    return len(set(keys.values())) == len(keys)
