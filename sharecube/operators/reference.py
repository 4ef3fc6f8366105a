"""The percentage cube by plain loops, for tests."""

from __future__ import annotations

from collections import defaultdict

from sharecube.functions import codes


def brute_force(rows: list[dict], dims: list[str], measure: str, least: float = -1, include_grand_total: bool = True) -> set[tuple]:
    """{(g_code, l_code, dims (null outside g), pct)} with wholes of more than ``least`` rows."""

    def sums(code: int) -> dict:
        out: dict[tuple, list] = defaultdict(lambda: [None, 0])
        for r in rows:
            key = tuple(r[n] if code >> i & 1 else None for i, n in enumerate(dims))
            if r[measure] is not None:
                out[key][0] = (out[key][0] or 0) + r[measure]
            out[key][1] += 1
        return out

    found = set()
    for g, l in codes.enumerate_pairs(len(dims), include_grand_total):
        wholes = sums(l)
        for key, (amount, _) in sums(g).items():
            whole, count = wholes[tuple(v if l >> i & 1 else None for i, v in enumerate(key))]
            if count > least:
                found.add((g, l, key, None if amount is None or not whole else float(amount) / float(whole)))
    return found
