"""Each stage of the corpus pipeline against plain Python on its own input."""

from __future__ import annotations

import corpus_pipeline as P
from ctxrank.llm import pii


def test_stages_keep_columns_and_decide(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    columns, seen = docs.columns, docs
    for name, stage in P.STAGES[:-1]:
        out = stage(spark, seen, small)
        assert out.columns == columns, name
        before, after = ({r.doc_id: r.text for r in d.collect()} for d in (seen, out))
        assert set(after) <= set(before) and len(after) > 0.5 * len(before)
        if name == "exact_dedup":
            lowered = [(t or "").translate({i: i + 32 for i in range(65, 91)}) for t in after.values()]
            assert len(set(lowered)) == len(lowered)
        if name == "personal_data":
            assert len(after) == len(before)
            assert not pii.pii_report(out).where("n_email > 0").collect()
        seen = out
    packed = P.STAGES[-1][1](spark, seen, small)
    assert packed.select("doc_id").distinct().count() == seen.count()
