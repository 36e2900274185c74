"""A document-at-a-time address trie in plain Python, the oracle of the distributed plans."""

from __future__ import annotations

from collections import Counter


def branch_of(domain, host, path):
    parts = [x for x in path.split("/") if x]
    nodes = [(0, "root"), (1, f"d:{domain}")]
    if host != domain:
        nodes.append((2, f"h:{host}"))
    nodes += [(3 + i, f"h:{host}/{'/'.join(parts[: i + 1])}") for i in range(len(parts) - 1)]
    return [*nodes, (99, f"k:{host}{path}")]


def classify(pages, rule):
    """pages: (page_id, domain, host, path, [hash per block]) in order; yields (page_id, level, [content per block])."""
    support, count = Counter(), Counter()
    for page_id, domain, host, path, hashes in pages:
        branch = branch_of(domain, host, path)
        for _, node in branch:
            support[node] += 1
            for h in set(hashes):
                count[node, h] += 1
        if rule.base == "root":
            level, node = branch[0]
        elif rule.base == "domain":
            level, node = branch[1]
        else:
            level, node = next((x for x in reversed(branch) if support[x[1]] >= rule.least), branch[0])
        limit = rule.c_max
        if rule.relax_at is not None and support[branch[1][1]] > rule.relax_at:
            limit = rule.relaxed_c_max
        yield page_id, level, [count[node, h] <= limit for h in hashes]
