import numpy as np
import pytest

from crowdgraph.functions import paths
from crowdgraph.operators import baselines


def test_paths_among_the_answered_records_of_a_larger_set(spark):
    rng = np.random.default_rng(6)
    n = 40
    for most, asked in ((12, [i for i in range(0, 24, 2)]), (2, [38, 39])):
        p = np.full((n, n), np.nan)
        for i in asked:
            for j in asked:
                if i < j and (rng.random() < 0.4 or len(asked) == 2):
                    p[i, j] = p[j, i] = rng.choice([0.05, 0.3, 0.6, 0.95])
        recs = spark.range(n).selectExpr("id * 3 - 9 AS record_id")
        edges = spark.createDataFrame([(i * 3 - 9, j * 3 - 9, float(p[i, j])) for i in range(n) for j in range(i + 1, n) if not np.isnan(p[i, j])], "left_id bigint, right_id bigint, p double")
        yes, no = paths.strengths(p)
        want = sorted((round(abs(yes[i, j] - no[i, j]), 9), i * 3 - 9, j * 3 - 9) for i in range(n) for j in range(i + 1, n) if np.isnan(p[i, j]))
        for k in (5, 60, 5000):
            got = baselines.select_path(edges, recs, k, most).orderBy("rank").collect()
            assert [(r.score, r.left_id, r.right_id) for r in got] == want[:k]
        with pytest.raises(ValueError, match="block them first"):
            baselines.select_path(edges, recs, 5, 1)
