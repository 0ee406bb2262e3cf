"""Piecewise-linear labels: what a traveller has driven at least when they are at a vertex at a given instant.

A label is a list of closed segments over arrival instants, sorted, disjoint but for end points, with gaps allowed; a
segment may be a single point, and the value at an instant is the least of the segments that hold it. All functions work on
plain numbers of any exact or inexact kind (floats in the engine, fractions in the tests). ``eps`` is the difference that
counts as equal.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from typing import NamedTuple

DRIVE, WAIT = 0, 1
START = -1  # predecessor of the first hop: the virtual departure
FAR = 10_000_000  # flat extension of profiles on both sides


class Segment(NamedTuple):
    """Cost c_lo..c_hi on [lo, hi]. WAIT: the traveller has been there since ``anchor``. Left ``pred`` at dep_lo..dep_hi."""

    lo: object
    hi: object
    c_lo: object
    c_hi: object
    kind: int = DRIVE
    anchor: object = None
    pred: int = START
    dep_lo: object = None
    dep_hi: object = None
    new: bool = True


def _part(a, b, x, lo, hi):
    """Value at x of the line from (lo, a) to (hi, b)."""
    return a if x <= lo or hi == lo else b if x >= hi else a + (b - a) * (x - lo) / (hi - lo)


def value(s: Segment, t):
    return _part(s.c_lo, s.c_hi, t, s.lo, s.hi)


def departure(s: Segment, t):
    """When the traveller who is there at t has left the predecessor."""
    return _part(s.dep_lo, s.dep_hi, t, s.lo, s.hi)


def clip(s: Segment, lo, hi) -> Segment | None:
    a, b = max(s.lo, lo), min(s.hi, hi)
    if a > b:
        return None
    if a == s.lo and b == s.hi:
        return s
    return s._replace(lo=a, hi=b, c_lo=value(s, a), c_hi=value(s, b), dep_lo=departure(s, a), dep_hi=departure(s, b))


# profiles: (instants, costs), flat outside


def cost_at(profile, t):
    ts, cs = profile
    if t <= ts[0]:
        return cs[0]
    if t >= ts[-1]:
        return cs[-1]
    k = bisect_right(ts, t) - 1
    return _part(cs[k], cs[k + 1], t, ts[k], ts[k + 1])


def pieces_between(profile, lo, hi):
    """(t1, t2, c1, c2) of the linear pieces that meet [lo, hi], flat ones outside the first and last point included."""
    ts, cs = profile
    n = len(ts)
    if lo < ts[0] or n == 1:
        yield (-FAR, ts[0], cs[0], cs[0])
    k = max(0, bisect_right(ts, lo) - 1)
    if k and ts[k] == lo:
        k -= 1
    while k + 1 < n and ts[k] <= hi:
        yield (ts[k], ts[k + 1], cs[k], cs[k + 1])
        k += 1
    if hi > ts[-1] or n == 1:
        yield (ts[-1], FAR, cs[-1], cs[-1])


def least_arrival(profile, t):
    """The earliest arrival of any departure at t or later; bounds what a tail at t or later can still bring."""
    ts, cs = profile
    best = t + cost_at(profile, t)
    for k in range(bisect_left(ts, t), len(ts)):
        if ts[k] >= best:
            break
        best = min(best, ts[k] + cs[k])
    return best


def latest_departure(profile, arrive):
    """The latest instant from which the edge ends at ``arrive`` or before."""
    ts, cs = profile
    if ts[-1] + cs[-1] <= arrive:
        return arrive - cs[-1]
    for k in range(len(ts) - 2, -1, -1):
        if ts[k] >= arrive:
            continue
        a, b = ts[k] + cs[k], ts[k + 1] + cs[k + 1]
        if b <= arrive:
            return ts[k + 1]
        if a <= arrive:
            return ts[k] + (ts[k + 1] - ts[k]) * (arrive - a) / (b - a)
    return min(arrive - cs[0], ts[0])


def is_fifo(profile) -> bool:
    ts, cs = profile
    return all(ts[k] + cs[k] <= ts[k + 1] + cs[k + 1] for k in range(len(ts) - 1))


def repaired(profile):
    """The profile of a traveller who may idle before entering: the least arrival of later departures, minus the departure."""
    ts, cs = profile
    bound = ts[-1] + cs[-1]
    out = [(ts[-1], cs[-1])]
    for k in range(len(ts) - 2, -1, -1):
        a, b = ts[k] + cs[k], ts[k + 1] + cs[k + 1]
        if a < bound < b:  # the piece passes the bound on its way up
            x = ts[k] + (ts[k + 1] - ts[k]) * (bound - a) / (b - a)
            out.append((x, bound - x))
        bound = min(bound, a)
        out.append((ts[k], bound - ts[k]))
    if bound < ts[0] + cs[0]:  # before the first point one idles up to it only from here on
        out.append((bound - cs[0], cs[0]))
    out.reverse()
    return [t for t, _ in out], [c for _, c in out]


# label operations


def extend(label, profile, pred, stay=0, head=None, tail=None) -> list[Segment]:
    """What the label's travellers bring to the other end of an edge.

    stay: the least wait at the tail. tail: bounds of the departure; head: bounds of the arrival.
    """
    out = []
    for s in label:
        lo, hi = s.lo + stay, s.hi + stay
        if tail is not None:
            lo, hi = max(lo, tail[0]), min(hi, tail[1])
        if lo > hi:
            continue
        for t1, t2, c1, c2 in pieces_between(profile, lo, hi):
            left, right = max(lo, t1), min(hi, t2)
            if left > right:
                continue
            wl, wr = _part(c1, c2, left, t1, t2), _part(c1, c2, right, t1, t2)
            al, ar = left + wl, right + wr
            cl, cr = value(s, left - stay) + wl, value(s, right - stay) + wr
            if al < ar:
                new = Segment(al, ar, cl, cr, DRIVE, None, pred, left, right)
            elif al > ar:
                new = Segment(ar, al, cr, cl, DRIVE, None, pred, right, left)
            elif cl <= cr:
                new = Segment(al, al, cl, cl, DRIVE, None, pred, left, left)
            else:
                new = Segment(al, al, cr, cr, DRIVE, None, pred, right, right)
            if head is not None:
                new = clip(new, *head)
            if new is not None:
                out.append(new)
    return out


def _rank(s: Segment):
    """Among equal values the older goes first, then the smaller predecessor, then driving."""
    return (s.new, s.pred, s.kind)


def _lowest(active, l, r, eps, out):
    """Appends the lower envelope of lines that all span [l, r]."""
    if len(active) == 1:
        out.append(clip(active[0], l, r))
        return
    while True:
        vl = [value(s, l) for s in active]
        vr = [value(s, r) for s in active]
        low = min(vl)
        best = min((k for k in range(len(active)) if vl[k] <= low + eps), key=lambda k: (vr[k], _rank(active[k])))
        near = [k for k in range(len(active)) if vl[k] <= low + eps and vr[k] <= vr[best] + eps]
        best = min(near, key=lambda k: _rank(active[k]))
        x, at = r, None
        for k in range(len(active)):
            if vr[k] < vr[best] - eps and vl[k] > vl[best]:
                d = vl[k] - vl[best]
                y = l + (r - l) * d / (d + vr[best] - vr[k])
                if l < y < x:
                    x, at = y, k
        out.append(clip(active[best], l, x))
        if at is None:
            return
        active = [s for k, s in enumerate(active) if k != best]
        l = x


def envelope(segments, eps=1e-9) -> list[Segment]:
    """The least of all segments at every instant, cut where another becomes the least."""
    if len(segments) < 2:
        return list(segments)
    segments = sorted(segments, key=lambda s: (s.lo, s.hi))
    cuts = sorted({x for s in segments for x in (s.lo, s.hi)})
    points: dict = {}
    for s in segments:
        if s.lo == s.hi:
            was = points.get(s.lo)
            if was is None or (s.c_lo, _rank(s)) < (was.c_lo, _rank(was)):
                points[s.lo] = s
    spans = [s for s in segments if s.lo < s.hi]
    out: list[Segment] = []
    active: list[Segment] = []
    nxt = 0
    for i, l in enumerate(cuts):
        active = [s for s in active if s.hi > l]
        while nxt < len(spans) and spans[nxt].lo <= l:
            active.append(spans[nxt])
            nxt += 1
        here = points.get(l)
        before = len(out)
        if active and i + 1 < len(cuts):
            _lowest(active, l, cuts[i + 1], eps, out)
        if here is not None:
            beside = [value(s, l) for s in (out[before - 1 : before] if before and out[before - 1].hi == l else []) + out[before : before + 1]]
            if not beside or here.c_lo < min(beside) - eps:
                out.insert(before, here)
    return glue(out, eps)


def glue(segments, eps=1e-9) -> list[Segment]:
    """Joins neighbours that lie on one line and lead back the same way."""
    out: list[Segment] = []
    for s in segments:
        if out:
            p = out[-1]
            if p.hi == s.lo and (p.kind, p.pred, p.new, p.anchor) == (s.kind, s.pred, s.new, s.anchor) and p.lo < p.hi and s.lo < s.hi:
                w = s.hi - p.lo
                straight = abs((p.c_lo * (s.hi - p.hi) + s.c_hi * (p.hi - p.lo)) - p.c_hi * w) <= eps * w and abs(p.c_hi - s.c_lo) <= eps
                if straight and p.dep_lo is not None and s.dep_hi is not None and abs(p.dep_hi - s.dep_lo) <= eps:
                    straight = abs((p.dep_lo * (s.hi - p.hi) + s.dep_hi * (p.hi - p.lo)) - p.dep_hi * w) <= 10 * eps * w
                elif straight:
                    straight = p.dep_lo is None and s.dep_lo is None
                if straight:
                    out[-1] = p._replace(hi=s.hi, c_hi=s.c_hi, dep_hi=s.dep_hi)
                    continue
        out.append(s)
    return out


def falling(segments, end, eps=1e-9) -> list[Segment]:
    """The label of a vertex where one may wait: never rising, flat where waiting is best, up to ``end``."""
    out: list[Segment] = []
    least = None  # (value, anchor, pred, departure, new)
    upto = None

    def wait(lo, hi, still_new=False):
        m, anchor, pred, dep, new = least
        if hi > lo:
            out.append(Segment(lo, hi, m, m, WAIT, anchor, pred, dep, dep, new or still_new))

    def reach(s, t, v):
        return (v, s.anchor if s.kind == WAIT else t, s.pred, departure(s, t), s.new)

    for s in segments:
        if s.lo > end:
            break
        if s.hi > end:
            s = clip(s, s.lo, end)
        if least is not None and upto < s.lo:
            wait(upto, s.lo)
        if least is None or s.c_lo < least[0] - eps:
            if s.c_hi > s.c_lo:  # rises: only its first instant is worth coming for
                out.append(s._replace(hi=s.lo, c_hi=s.c_lo, dep_hi=s.dep_lo))
                least = reach(s, s.lo, s.c_lo)
                wait(s.lo, s.hi)
            else:
                out.append(s)
                least = reach(s, s.lo if s.c_hi == s.c_lo else s.hi, s.c_hi)
        elif s.c_hi < least[0] - eps:
            m = least[0]
            x = s.lo if s.c_lo <= m else s.lo + (s.hi - s.lo) * (s.c_lo - m) / (s.c_lo - s.c_hi)
            wait(s.lo, x)
            out.append(clip(s, x, s.hi))
            least = reach(s, s.hi, s.c_hi)
        else:
            wait(s.lo, s.hi, s.kind == WAIT and s.new)
        upto = s.hi if upto is None else max(upto, s.hi)
    if least is not None and upto < end:
        wait(upto, end)
    return glue(out, eps)


def merge(old, candidates, parking_end=None, eps=1e-9) -> tuple[list[Segment], list[Segment]]:
    """(label, changed part) after candidates reach a vertex; parking_end: up to when one may wait there, None if not at all."""
    if not candidates:
        return list(old), []
    # only what meets the candidates can change
    a, b = bisect_left(old, min(s.lo for s in candidates), key=lambda s: s.hi), bisect_right(old, max(s.hi for s in candidates), key=lambda s: s.lo)
    low = envelope(_marked(old[a:b], False) + _marked(candidates, True), eps)
    if parking_end is not None:
        low = falling(glue(_marked(old[:a], False) + low + _marked(old[b:], False), eps), parking_end, eps)
        return low, [s for s in low if s.new]
    left, right = max(a - 1, 0), b + 1
    return old[:left] + glue(_marked(old[left:a] + low + old[b:right], False), eps) + old[right:], [s for s in low if s.new]


def _marked(segments, new) -> list[Segment]:
    return [s if s.new == new else s._replace(new=new) for s in segments]


def label_min(label):
    """(value, earliest instant) of the least cost, or None."""
    best = None
    for s in label:
        for t, c in ((s.lo, s.c_lo), (s.hi, s.c_hi)):
            if best is None or c < best[0] or (c == best[0] and t < best[1]):
                best = (c, t)
    return best


def label_at(label, t, eps=1e-7):
    """The least segment that holds t, or None."""
    near = [s for s in label if s.lo - eps <= t <= s.hi + eps]
    return min(near, key=lambda s: (value(s, t), *_rank(s)[1:]), default=None)


def turning_points(label) -> int:
    """Number of distinct (instant, cost) points between pieces."""
    return len({(s.lo, s.c_lo) for s in label} | {(s.hi, s.c_hi) for s in label})


def orientation(p, q, r):
    """Twice the signed area of the triangle p, q, r: positive if r lies to the left of the way from p to q."""
    return (q[0] - p[0]) * (r[1] - p[1]) - (q[1] - p[1]) * (r[0] - p[0])


def crossing(p, q, r, s):
    """Where the segments p-q and r-s cross in their insides, or None."""
    a, b, c, d = orientation(r, s, p), orientation(r, s, q), orientation(p, q, r), orientation(p, q, s)
    if a * b >= 0 or c * d >= 0:
        return None
    f = a / (a - b)
    return (p[0] + (q[0] - p[0]) * f, p[1] + (q[1] - p[1]) * f)
