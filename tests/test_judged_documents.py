"""Accuracy queries work on the texts with a label, and on all of them."""

import pandas as pd
import pytest

from gapline.plans import registry
from gapline.sources import tables

NAMES = ("always_connector", "class_balance", "confusion", "accuracy_by_phase", "accuracy_after_change", "accuracy_curve", "accuracy_stability", "accuracy_all", "day_accuracy_rule", "accuracy_grid", "day_accuracy_grid")


@pytest.fixture(scope="module")
def given(tmp_path_factory):
    at = tmp_path_factory.mktemp("judged")
    docs = pd.DataFrame({"doc_id": range(40), "source": ["ab"[i % 2] for i in range(40)], "n_chars": [(i * 37) % 90 + (20_000 if i == 12 else 0) for i in range(40)]})
    docs.loc[38, "source"] = None
    docs.to_parquet(at / "documents.parquet")
    pd.DataFrame({"doc_id": [i for i in range(40) if i % 5], "quality": [int(i % 3 > 0) for i in range(40) if i % 5]}).to_parquet(at / "labels.parquet")
    return str(at), docs[docs["source"].notna() & (docs["doc_id"] % 5 > 0)]


def test_places_thirds_and_truth(spark, given):
    path, docs = given
    want = []
    for source, rows in docs.groupby("source"):
        total, begun = len(rows), {}
        for k, (doc, n) in enumerate(zip(rows["doc_id"], rows["n_chars"], strict=True)):
            phase = k * 3 // total
            want.append((source, k + 1, n, "S" if doc % 3 == 0 else "C", phase, k - begun.setdefault(phase, k)))
    got = tables.judged_documents(spark, path).select("sensor", "pos", "gap", "truth", "phase", "since").collect()
    assert sorted(tuple(r) for r in got) == sorted(want)


@pytest.mark.parametrize("name", NAMES)
def test_every_label_counts(spark, given, name):
    path, docs = given
    rows, n, low = registry.QUERIES[name](spark, path).collect(), len(docs), int((docs["doc_id"] % 3 == 0).sum())
    if name == "class_balance":
        assert (rows[0]["n"], rows[0]["separators"]) == (n, low)
    elif name == "confusion":
        assert {r["truth"]: r["as_c"] + r["as_s"] for r in rows} == {"S": low, "C": n - low}
    elif name in ("always_connector", "accuracy_curve", "accuracy_all", "accuracy_grid"):
        assert {r["n"] for r in rows} == {n}
    elif name == "day_accuracy_grid":
        assert {r["n"] for r in rows} == {n - 1}
    elif name == "day_accuracy_rule":
        assert {r["forced"]: r["n"] for r in rows} == {True: 1, False: n - 1}
    elif name == "accuracy_by_phase":
        assert len(rows) == 3 and sum(r["n"] for r in rows) == n
    elif name == "accuracy_after_change":
        assert 0 < rows[0]["n"] < n
    else:
        assert {r["method"] for r in rows} == {"simple", "ladder"}
