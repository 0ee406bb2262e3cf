"""Label functions against pointwise evaluation, in exact fractions."""

import random
from fractions import Fraction as Fr

from tdroute.functions import pwl


def _segments(rng, n):
    out = []
    for _ in range(n):
        a = rng.randint(0, 20)
        b = a + rng.randint(0, 6)
        c, d = rng.randint(1, 20), rng.randint(1, 20)
        out.append(pwl.Segment(Fr(a), Fr(b), Fr(c), Fr(d if b > a else c), 0, None, rng.randint(0, 3), Fr(a - 3), Fr(b - 3), True))
    return out


def _least(segs, t):
    return min((pwl.value(s, t) for s in segs if s.lo <= t <= s.hi), default=None)


def test_envelope_and_closure():
    rng = random.Random(1)
    for _ in range(300):
        segs = _segments(rng, rng.randint(1, 6))
        low = pwl.envelope(segs, 0)
        closed = pwl.falling(low, Fr(26), 0)
        for k in range(26 * 4 + 1):
            t = Fr(k, 4)
            assert _least(segs, t) == _least(low, t)
            assert _least(closed, t) == min([min(pwl.value(s, min(s.hi, t)), s.c_lo) for s in low if s.lo <= t], default=None)
        for a, b in zip(closed, closed[1:]):
            assert a.c_hi >= b.c_lo  # never rises
        for s in closed:
            if s.kind == pwl.WAIT:
                assert _least(low, s.anchor) == s.c_lo


def test_profiles():
    rng = random.Random(2)
    for _ in range(200):
        ts = sorted(rng.sample(range(40), rng.randint(1, 6)))
        p = ([Fr(t) for t in ts], [Fr(rng.randint(1, 20)) for _ in ts])
        r = pwl.repaired(p)
        assert pwl.is_fifo(r)
        for k in range(-8, 168, 3):
            t = Fr(k, 4)
            assert t + pwl.cost_at(r, t) == pwl.least_arrival(p, t)
            d = pwl.latest_departure(p, t + 10)
            assert d + pwl.cost_at(p, d) <= t + 10
            assert all(d + Fr(j, 8) + pwl.cost_at(p, d + Fr(j, 8)) > t + 10 for j in range(1, 30))


def test_crossing():
    assert pwl.crossing((0, 0), (10, 10), (0, 10), (10, 0)) == (5, 5)
    assert pwl.crossing((0, 0), (1, 1), (0, 10), (10, 0)) is None
    assert pwl.orientation((0, 0), (1, 0), (0, 1)) > 0


def test_reversed_and_collapsed_pieces():
    steep = ([0, 1], [10, 2])  # leaving later arrives earlier
    [s] = [x for x in pwl.extend([pwl.Segment(0, 1, 0, 0)], steep, 7) if x.lo < x.hi]
    assert (s.lo, s.hi, s.c_lo, s.c_hi, s.dep_lo, s.dep_hi) == (3, 10, 2, 10, 1, 0)
    together = ([0, 5], [10, 5])  # all departures arrive at 10
    points = [x for x in pwl.extend([pwl.Segment(0, 5, 0, 0)], together, 7) if x.lo == x.hi == 10]
    assert min(x.c_lo for x in points) == 5
