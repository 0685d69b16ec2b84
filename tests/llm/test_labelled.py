"""Held-out accuracy of the two classifiers on the given labels, and the bound of their samples."""

import pyarrow as pa
import pytest

from focalrules.llm import quality, toxicity
from focalrules.llm.common import table
from focalrules.llm.labelled import within_bytes

SF = "/root/testdata/sf0.1"


@pytest.mark.parametrize("classify, label, recall, fall_out", [(toxicity.classify_toxicity, "toxic", 0.9, 0.01), (quality.classify_quality, "quality", 0.97, 0.05)])
def test_held_out_accuracy(spark, classify, label, recall, fall_out):
    labels = table(spark, SF, "labels")
    found = classify(table(spark, SF, "documents"), labels).filter("held_out").join(labels.filter(f"{label} is not null"), "doc_id")
    counts = {(r[label], r.predicted): r["count"] for r in found.groupBy(label, "predicted").count().collect()}
    positives, negatives = (counts.get((y, 0), 0) + counts.get((y, 1), 0) for y in (1, 0))
    assert positives and negatives
    assert counts.get((1, 1), 0) >= recall * positives and counts.get((0, 1), 0) <= fall_out * negatives, counts


def test_samples_are_bounded_in_bytes():
    batch = pa.RecordBatch.from_arrays([pa.array(["abc", "de", "fghi"]), pa.array([1, 0, 1])], names=["text", "label"])
    assert list(within_bytes([batch, batch], 6)) == [("abc", 1), ("de", 0)] and len(list(within_bytes([batch, batch], 100))) == 6
    assert list(within_bytes([batch], 1)) == [("abc", 1)] and list(within_bytes([], 1)) == []
