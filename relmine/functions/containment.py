"""When a data-sequence holds a pattern under a window and gaps."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import functions as F


def pair_predicate(i: int, j: int, window: int, min_gap: int, max_gap: int | None, eno: str = "e", time: str = "t"):
    """Condition between places i < j, from columns e0.. and t0..: one element within the window,
    neighbouring elements more than min_gap and at most max_gap apart, others free."""
    step = F.col(f"{eno}{j}") - F.col(f"{eno}{i}")
    gap = F.col(f"{time}{j}") - F.col(f"{time}{i}")
    near = gap > min_gap
    if max_gap is not None:
        near = near & (gap <= max_gap)
    return F.when(step == 0, F.abs(gap) <= window).when(step == 1, near).otherwise(F.lit(True))


def pred_columns(k: int, window: int, min_gap: int, max_gap: int | None):
    found = F.lit(True)
    for j in range(1, k):
        for i in range(j):
            found = found & pair_predicate(i, j, window, min_gap, max_gap)
    return found


def contains(enos: Sequence[int], times: Sequence[int], window: int, min_gap: int, max_gap: int | None) -> bool:
    """The pairwise condition for one choice of times."""
    for j in range(1, len(enos)):
        for i in range(j):
            gap, step = times[j] - times[i], enos[j] - enos[i]
            if step == 0 and abs(gap) > window or step == 1 and not (gap > min_gap and (max_gap is None or gap <= max_gap)):
                return False
    return True


def contains_spans(enos: Sequence[int], times: Sequence[int], window: int, min_gap: int, max_gap: int | None) -> bool:
    """The same by elements: every element's span within the window; from the end of one to the start of
    the next more than min_gap, from start to end at most max_gap."""
    spans: dict[int, list[int]] = {}
    for e, t in zip(enos, times, strict=True):
        spans.setdefault(e, []).append(t)
    rows = [(min(v), max(v)) for _, v in sorted(spans.items())]
    if any(b - a > window for a, b in rows):
        return False
    return all(c - b > min_gap and (max_gap is None or d - a <= max_gap) for (a, b), (c, d) in zip(rows[:-1], rows[1:], strict=True))


def advance(state: tuple | None, same: bool, t: int, window: int, min_gap: int, max_gap: int | None) -> tuple | None:
    """Next state (start and end of the element before and of the current one) or None if t doesn't fit."""
    if state is None:
        return (None, None, t, t)
    ps, pe, cs, ce = state
    if same:
        cs, ce = min(cs, t), max(ce, t)
        if ce - cs > window or pe is not None and (t - pe <= min_gap or max_gap is not None and t - ps > max_gap):
            return None
        return (ps, pe, cs, ce)
    if t - ce <= min_gap or max_gap is not None and t - cs > max_gap:
        return None
    return (cs, ce, t, t)


def contains_lists(enos: Sequence[int], lists: Sequence[Sequence[int]], window: int, min_gap: int, max_gap: int | None) -> bool:
    """Do the items' time lists hold the pattern?  Places are taken in turn; the states that can still be
    continued are kept as a set, so no choice is tried twice."""
    states: set = {None}
    for place, times in enumerate(lists):
        same = place > 0 and enos[place] == enos[place - 1]
        states = {s for old in states for t in times if (s := advance(old, same, t, window, min_gap, max_gap)) is not None}
        if not states:
            return False
    return True
