"""Small inputs with known answers."""
import math
import random

from geotwin.model import GEO_SERIES


def z(v):
    m = sum(v) / len(v)
    s = math.sqrt(sum((x - m) ** 2 for x in v) / len(v))
    return [(x - m) / s for x in v]


def worked_example(spark):
    """Two sets of 5 and 6 objects; at (500, 0.4) exactly three pairs match."""
    shape = {"A": [math.sin(2 * math.pi * i / 12) for i in range(12)], "B": [math.cos(2 * math.pi * i / 12) for i in range(12)], "C": [math.sin(4 * math.pi * i / 12) for i in range(12)]}

    def obj(i, x, y, s, bump=None):
        v = list(shape[s])
        if bump is not None:
            v[bump] += 0.05
        return (i, float(x), float(y), z(v))

    R = [obj(1, 1000, 1000, "A"), obj(2, 2000, 4000, "C", 3), obj(3, 1600, 1300, "A", 5), obj(4, 3000, 1000, "C"), obj(5, 4000, 4000, "B")]
    S = [obj(1, 500, 4500, "B", 2), obj(2, 4200, 4100, "B", 7), obj(3, 3050, 1050, "A"), obj(4, 4500, 1000, "C"), obj(5, 1300, 1100, "A", 1), obj(6, 2200, 3000, "A")]
    return spark.createDataFrame(R, GEO_SERIES), spark.createDataFrame(S, GEO_SERIES)


EXAMPLE_PAIRS = {(1, 5): (316.228, 0.0659), (3, 5): (360.555, 0.0996), (5, 2): (223.607, 0.0634)}


def points(spark, rows, n=4):
    """Objects with one shared series at given places."""
    return spark.createDataFrame([(i, float(x), float(y), z([float(k % 3) for k in range(n)])) for i, (x, y) in enumerate(rows)], GEO_SERIES)


def cloud(spark, n, seed=1, length=24, extent=1000.0, kinds=5):
    """Random places; series are noisy copies of a few shapes."""
    rng = random.Random(seed)
    fixed = random.Random(0)
    shapes = [[fixed.gauss(0, 1) for _ in range(length)] for _ in range(kinds)]
    rows = [(i, rng.uniform(0, extent), rng.uniform(0, extent), z([v + rng.gauss(0, 0.05) for v in rng.choice(shapes)])) for i in range(n)]
    return spark.createDataFrame(rows, GEO_SERIES)


def pairs(df):
    return sorted((r.r_id, r.s_id) for r in df.select("r_id", "s_id").collect())


def brute(R, S, eps_sp, eps_ts, mode):
    out = []
    S = S.collect()
    for r in R.collect():
        for s in S:
            if (mode == "ordered" and r.id == s.id) or (mode == "unordered" and r.id >= s.id):
                continue
            if math.hypot(r.x - s.x, r.y - s.y) <= eps_sp and math.dist(r.series, s.series) <= eps_ts:
                out.append((r.id, s.id))
    return sorted(out)
