"""The cut comes from the chi-square law alone, and repeated lines or words reject by themselves."""

import math

import numpy as np
import pytest

from closeset.llm import quality_rules


def test_cut_of_normal_rows():
    assert abs(quality_rules.quantile(0.975, 5) - 12.8325) < 1e-3 and abs(quality_rules.chi_square(7.0, 7) - 0.5711) < 1e-3
    rng = np.random.default_rng(3)
    d2 = (rng.normal(size=(400_000, 5)) ** 2).sum(axis=1)
    near = d2 <= np.quantile(d2, quality_rules.H)
    spread = d2[near].mean() / 5  # of the nearest share, along each axis
    assert abs((np.sqrt(d2 / spread) <= quality_rules.cut()).mean() - 0.975) < 0.002
    assert quality_rules.CUT == pytest.approx(quality_rules.cut(), abs=1e-6)


def test_one_statistic_rejects(spark):
    rng = np.random.default_rng(1)
    words = lambda n: [str(rng.integers(10**8, 10**9)) for _ in range(n)]
    page = lambda: "\n".join(" ".join(words(6)) for _ in range(20))
    rows = [(i, page(), "en", "s") for i in range(300)]
    line = " ".join(words(2))
    rows.append((900, "\n".join([line] * 2 + [" ".join(words(60))]), "en", "s"))
    # 96 of 100 lines repeat one word each, which is a repeated line but never a window of three that repeats more than half the words
    rows.append((901, "\n".join(["x"] * 96 + [" ".join(words(50)) for _ in range(4)]), "en", "s"))
    # 45 % of the words lie in repeated windows of three, on lines of their own
    again = words(9)
    rows.append((902, "\n".join([" ".join([*again, w]) for w in words(5)] + [" ".join(words(10)) for _ in range(5)]), "en", "s"))
    got = {r["doc_id"]: r for r in quality_rules.quality(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    assert not got[901]["base_failed"] and not got[901]["kept"]
    assert not got[902]["base_failed"] and got[902]["n_repeat_words"] == 45 and got[902]["n_dup_lines"] == 0 and not got[902]["kept"]
    assert math.log(1 + 20 * 0.45) / 0.5 < 6.6  # what the former cut could not reach
    assert sum(not got[i]["kept"] for i in range(300)) <= 15
