"""Each stage against plain Python over all that its predecessor kept."""

import corpus_pipeline
from projbin.llm import pii
from projbin.llm.common import table
from projbin.llm.decontaminate import contamination
from projbin.llm.quality_rules import quality_rules

from .test_operators import SPACE, plain_components, plain_fingerprint


def test_stages(spark, sf, tmp_path):
    docs = table(spark, sf, "documents")
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf)
        if name != "packing":
            assert out.dtypes == docs.dtypes
        out.write.parquet(str(tmp_path / name))
        seen[name] = (docs, out := spark.read.parquet(str(tmp_path / name)))
        docs = out
    ids = lambda df: sorted(r["doc_id"] for r in df.select("doc_id").collect())
    text = lambda df: {r["doc_id"]: r["text"] for r in df.collect()}

    before, after = seen["quality_rules"]
    kept = quality_rules(before, table(spark, sf, "conversations")).where("kept")
    assert ids(after) == ids(kept) and 0 < after.count() < before.count()

    before, after = seen["near_duplicates"]
    fps = {i: plain_fingerprint(t) for i, t in text(before).items()}
    roots, least = plain_components(set(fps.values())), {}
    for i, f in fps.items():
        least[roots[f]] = min(i, least.get(roots[f], i))
    assert ids(after) == sorted(least.values())

    before, after = seen["decontamination"]
    judged = {r["doc_id"]: r for r in contamination(before, table(spark, sf, "benchmark")).collect()}
    assert ids(after) == sorted(i for i, r in judged.items() if not r["contaminated"])
    old, new = text(before), text(after)
    assert all((new[i] == old[i]) == (judged[i]["n_hit"] == 0) for i in new)

    before, after = seen["personal_data"]
    weights, new = pii.default_weights(), text(after)
    assert new == {i: pii.masked(t, pii.find_spans(t, weights)[1]) for i, t in text(before).items()}
    assert all(r["n_chars"] == len(r["text"]) for r in after.collect())

    before, after = seen["packing"]
    words = {}
    for r in after.collect():
        words[r["doc_id"]] = words.get(r["doc_id"], 0) + r["n_words"]
    assert words == {i: len(SPACE.findall(t)) for i, t in text(before).items()}
    assert sorted(map(str, corpus_pipeline.run(spark, sf).collect())) == sorted(map(str, after.collect()))
