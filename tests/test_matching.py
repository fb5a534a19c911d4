"""Hit segments and the best disjoint set, against brute force."""

import random
from itertools import combinations

from pyspark.sql import functions as F

from rederive.plans.match import Segment, SegmentIndex, choose_disjoint, detect_pattern, gaps, match_segments, match_segments_bruteforce
from rederive.policy import InsertPolicy


def test_segment_fingerprints_are_those_of_the_stretch():
    rng = random.Random(1)
    fps = [f"{rng.getrandbits(128):032x}" for _ in range(12)]
    whole = SegmentIndex(fps)
    for i in range(12):
        for j in range(i, 13):
            assert whole.fp(i, j) == SegmentIndex(fps[i:j]).fp()


def test_matching_equals_brute_force_with_repeated_extents():
    rng = random.Random(2)
    for _ in range(60):
        kinds = [f"{rng.getrandbits(128):032x}" for _ in range(4)]
        fps = [rng.choice(kinds) for _ in range(rng.randint(1, 12))]
        index = SegmentIndex(fps)
        entries = []
        for k in range(8):
            part = [rng.choice(kinds) for _ in range(rng.randint(1, 4))]
            if rng.random() < 0.6:
                i = rng.randrange(len(fps))
                part = fps[i : i + rng.randint(1, 5)]
            entries.append((part[0], part[-1], len(part), SegmentIndex(part).fp(), float(k + 1), k))
        key = lambda s: (s.lo, s.hi, s.ref)
        assert sorted(match_segments(entries, index), key=key) == sorted(match_segments_bruteforce(entries, index), key=key)


def test_best_disjoint_equals_exhaustive_search():
    rng = random.Random(3)
    for _ in range(80):
        segs = []
        for k in range(rng.randint(0, 9)):
            lo = rng.randrange(12)
            segs.append(Segment(lo, lo + rng.randint(1, 5), rng.randint(0, 9), k))
        best = 0
        for n in range(len(segs) + 1):
            for some in combinations(segs, n):
                order = sorted(some, key=lambda s: s.lo)
                if all(a.hi <= b.lo for a, b in zip(order, order[1:])):
                    best = max(best, sum(s.saving for s in some))
        chosen, total = choose_disjoint(segs)
        assert total == best == sum(s.saving for s in chosen)
        assert all(a.hi <= b.lo for a, b in zip(chosen, chosen[1:]))
        covered = sorted([(s.lo, s.hi) for s in chosen] + gaps(chosen, 0, 17))
        assert covered[0][0] == 0 and covered[-1][1] == 17 and all(a[1] == b[0] for a, b in zip(covered, covered[1:]))


def test_patterns():
    assert detect_pattern([(0, 2), (0, 3), (0, 5)]) == "append"
    assert detect_pattern([(0, 3), (1, 4), (2, 5)]) == "slide"
    assert detect_pattern([(0, 3), (2, 3)]) == "mixed" and detect_pattern([(0, 1)]) == "single"


def test_insertion_thresholds_follow_pressure():
    p = InsertPolicy()
    assert p.thresholds(1.0) == (0.0, 0.0) and p.thresholds(0.0) == (p.theta_lookups, p.theta_benefit)
    assert p.should_place(1, 1.0) and not p.should_place(1, 0.0) and p.should_place(3, 0.0)
    assert p.should_keep(1e6, 10, 0.0) and not p.should_keep(1.0, 10**9, 1.0)
    assert not InsertPolicy(mode="finals").should_place(99, 1.0) and InsertPolicy(mode="all").should_place(0, 0.0)


def test_chosen_intervals_are_the_best_of_all_orders(spark, sf):
    from rederive.workloads import fleet

    all_of_them = fleet.segments(spark, sf).collect()
    best = [0.0] * 101
    for p in range(1, 101):
        best[p] = max([best[p - 1], *(best[r["lo"]] + float(r["saving"]) for r in all_of_them if r["hi"] == p)])
    chosen = sorted(fleet.interval_chosen(spark, sf).collect(), key=lambda r: r["lo"])
    assert all(a["hi"] <= b["lo"] for a, b in zip(chosen, chosen[1:]))
    assert len(all_of_them) == spark.read.parquet(f"{sf}/orders.parquet").join(spark.read.parquet(f"{sf}/lineitem.parquet"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").count()
    assert abs(sum(r["saving"] for r in chosen) - best[-1]) < 0.01
