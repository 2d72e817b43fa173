"""Joins on one unique key, the special case that was solved first: with lookups, by sorted access alone, and balanced.

All inputs must be unique on ``key``; this is checked by a count.  Rows come in bands; lookups by key are batched.  Keys
that were seen in part are kept only while they could still reach the k best: bounds fall and the k-th score rises, so a
key that is dropped never matters again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import RankedNode
from ..sources.bands import Cursor, KeyIndex, PlainBands
from ..sources.scratch import path
from .joins import local_rows
from .kernel import Measures


def check_unique(node: RankedNode, key: str) -> None:
    for leaf in node.leaves:
        n, d = leaf.frame.agg(F.count("*"), F.count_distinct(f"{leaf.name}__{key}")).first()
        if n != d:
            raise ValueError(f"{leaf.name} is not unique on {key}")


class _Scan:
    def __init__(self, node: RankedNode, key: str, band: int):
        self.node, self.key = node, key
        self.cursors = {leaf.name: Cursor(PlainBands(leaf), leaf.name, leaf.score, leaf.ids, band) for leaf in node.leaves}
        self.depth = 0
        self.seen: dict = {}  # key value -> {leaf: row}

    def advance(self, n: int, done=()) -> bool:
        """Reads n more rows of each input, but for keys that were answered; False at the end of all."""
        any_row = False
        for name, c in self.cursors.items():
            for at in range(self.depth, self.depth + n):
                if (r := c.row(at)) is None:
                    break
                any_row = True
                if (value := r[2][f"{name}__{self.key}"]) not in done:
                    self.seen.setdefault(value, {})[name] = r
        self.depth += n
        return any_row

    def last(self) -> dict[str, float]:
        return {n: c.last_read() for n, c in self.cursors.items() if c.last_read() is not None}

    def ended(self) -> set[str]:
        return {n for n, c in self.cursors.items() if c.row(self.depth) is None}

    def answer(self, rows: dict) -> tuple:
        return self.node.merged_scalar({n: r[0] for n, r in rows.items()}), tuple(x for leaf in self.node.leaves for x in rows[leaf.name][1])


def _look_up(scan: _Scan, indexes: dict[str, KeyIndex], counts: dict[str, int]) -> None:
    """Completes every key that is held; what has no partner somewhere goes."""
    for name, index in indexes.items():
        missing = [v for v, rows in scan.seen.items() if name not in rows]
        if missing:
            got = index.fetch(missing)
            counts[index.column] = counts.get(index.column, 0) + len(got)
            leaf = index.source
            for r in got:
                scan.seen[r[index.column]][name] = (r[leaf.score], tuple(r[c] for c in leaf.ids), r)


def _run(node: RankedNode, key: str, k: int, batch: int, every: int | None) -> tuple[DataFrame, Measures]:
    check_unique(node, key)
    scan = _Scan(node, key, batch)
    indexes = {leaf.name: KeyIndex.build(leaf, key, path(leaf.frame.sparkSession, "index")) for leaf in node.leaves} if every else {}
    counts: dict[str, int] = {}
    best: list[tuple] = []
    done: set = set()
    peak = turn = 0
    over = not k

    def settle(looked_up: bool) -> None:
        nonlocal best
        for value in [v for v, rows in scan.seen.items() if len(rows) == len(scan.cursors)]:
            best.append(scan.answer(scan.seen.pop(value)))
            done.add(value)
        if looked_up:
            done.update(scan.seen)  # keys without a partner in some input
            scan.seen.clear()
        best = sorted(best, key=lambda a: (-a[0], a[1]))[:k]

    while not over and scan.advance(batch, done if every else ()):
        turn += 1
        peak = max(peak, len(scan.seen))
        ask = bool(every) and turn % every == 0
        if ask:
            _look_up(scan, indexes, counts)
        settle(ask)
        last, ended = scan.last(), scan.ended()
        kth = best[-1][0] if len(best) == k else None
        # unseen keys reach at most the merged last scores; keys seen in part, their own scores with the rest's last
        for value, rows in list(scan.seen.items()):
            lacking = set(last) - set(rows)
            if lacking & ended or (kth is not None and kth > node.merged_scalar({n: rows[n][0] if n in rows else last[n] for n in last})):
                del scan.seen[value]
        over = kth is not None and not scan.seen and (len(ended) == len(last) or kth > node.merged_scalar(last))
    if every and not over:
        _look_up(scan, indexes, counts)
        settle(True)
    return local_rows(node.leaves[0].frame.sparkSession, node, best), Measures({n: c.read for n, c in scan.cursors.items()}, counts, peak, turn)


def key_threshold(node: RankedNode, key: str, k: int, batch: int = 64) -> tuple[DataFrame, Measures]:
    """Each row met by sorted access is completed at once by lookups in all other inputs; stops at the threshold."""
    return _run(node, key, k, batch, 1)


def key_sorted_only(node: RankedNode, key: str, k: int, batch: int = 64) -> tuple[DataFrame, Measures]:
    """No lookups: interval bounds per key from the scores met so far and the last ones read."""
    return _run(node, key, k, batch, None)


def key_balanced(node: RankedNode, key: str, k: int, h: int = 4, batch: int = 64) -> tuple[DataFrame, Measures]:
    """Lookups only every h batches, h being the cost of a lookup over that of a sorted access."""
    return _run(node, key, k, batch, max(1, h))
