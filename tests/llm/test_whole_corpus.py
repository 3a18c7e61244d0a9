"""Corpus operators over all their input, against brute force."""

import numpy as np
import pytest

from trajengine.llm import mixing, suffix_dedup


@pytest.mark.parametrize(("targets", "most"), [({"good": 0.7, "poor": 0.25, "toxic": 0.05}, None), ({"good": 0.7, "poor": 0.25, "toxic": 0.05}, 4.0), (mixing.TARGETS, None)])
def test_document_rates_meet_the_targets(spark, targets, most, monkeypatch):
    rng = np.random.default_rng(3)
    rows = []
    for i in range(400):
        p = rng.dirichlet([0.4, 0.4, 0.4])
        rows.append((i, int(rng.integers(1, 500)), *map(float, p)))
    rows.append((400, 0, 1.0, 0.0, 0.0))
    df = spark.createDataFrame(rows, "doc_id long, n_tokens long, p_good double, p_poor double, p_toxic double")
    monkeypatch.setattr(mixing, "learn", lambda docs, labels: None)
    monkeypatch.setattr(mixing, "memberships", lambda docs, model: df)
    docs = spark.createDataFrame([(0, "")], "doc_id long, text string")
    got = mixing.document_rates(docs, docs, targets, most=most).collect()
    n = np.array([r.n_tokens for r in got], float)
    p = np.array([[r.p_good, r.p_poor, r.p_toxic] for r in got])
    rate = np.array([r.rate for r in got])
    assert (rate >= 0).all() and (most is None or (rate <= most).all())
    assert np.allclose((rate * n) @ p / n.sum(), [targets[d] for d in mixing.DOMAINS], atol=1e-4)


def test_targets_that_cannot_be_met_are_reported(spark):
    df = spark.createDataFrame([(10, 1.0, 0.0, 0.0), (10, 0.5, 0.5, 0.0)], "n_tokens long, p_good double, p_poor double, p_toxic double")
    with pytest.warns(UserWarning, match="targets not met"):
        _, residual = mixing.fit_rates(df, {"good": 0.5, "toxic": 0.5})
    assert residual["toxic"] == pytest.approx(-0.5) and abs(residual["good"]) < 1e-4


def test_suffix_dedup_of_shared_and_missing_ids(spark):
    a, b, c = (" ".join(f"{w}{i}" for i in range(60)) for w in ("ant", "bee", "cow"))
    rows = [(7, a), (7, a), (7, a), (7, "x " + b), (8, b + " tail"), (None, c), (None, c), (None, "short"), (None, "short"), (None, None), (3, c), (7, "short"), (-(1 << 63), "low " + c)]
    order = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    seen, want = set(), []
    for i, text in order:
        raw = (text or "").encode()
        gone = np.zeros(len(raw), bool)
        for at in range(len(raw) - 99):
            window = raw[at : at + 100]
            if window in seen:
                gone[at : at + 100] = True
            seen.add(window)
        want.append((i, bytes(np.frombuffer(raw, np.uint8)[~gone]), len(raw), int(gone.sum())))
    got = suffix_dedup.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), 100).collect()
    plain = lambda x: sorted(map(repr, x))
    assert plain((r.doc_id, bytes(r.kept), r.n_bytes, r.n_removed) for r in got) == plain(want)
