"""The pipeline's stages against brute force, and its contract."""

import corpus_pipeline as pipeline
import pyarrow as pa
from pyspark.sql import functions as F

from pairbits.llm import bpe, decontamination, quality, queries, support


def test_stages(spark, sf, tmp_path):
    docs = queries.table(spark, sf, "documents")
    columns = docs.columns
    seen = {}
    for k, (name, stage) in enumerate(pipeline.STAGES):
        out = stage(spark, docs, sf)
        out.write.parquet(str(tmp_path / name))
        out = spark.read.parquet(str(tmp_path / name))
        if k < len(pipeline.STAGES) - 1:
            assert out.columns == columns
        seen[name] = {r["doc_id"]: r for r in out.collect()}
        docs = out
    before = {r["doc_id"]: r for r in queries.table(spark, sf, "documents").collect()}
    # 1: rows above the threshold, and only those
    model = quality.fit(queries.table(spark, sf, "documents"), queries.table(spark, sf, "labels"))
    good = {r[0] for r in quality.score(queries.table(spark, sf, "documents"), model).where(F.col("score") >= quality.THRESHOLD).select("doc_id").collect()}
    assert set(seen["quality"]) == good
    # 2: one document of each group of near copies
    from test_simhash import brute_components, brute_print

    ids = sorted(good)
    want = brute_components([(i, brute_print(before[i]["text"])) for i in ids], 4)
    assert set(seen["near_dedup"]) == {ids[k] for k in set(want)}
    # 3: repeated windows go
    from test_substring_dedup import brute, words

    ids = sorted(seen["near_dedup"])
    for i, kept in zip(ids, brute([before[i]["text"] for i in ids], 35)):
        text = seen["substring_dedup"][i]["text"]
        assert words(text) == kept and seen["substring_dedup"][i]["n_chars"] == len(text)
    # 4: documents with an item go
    norm = lambda t: " ".join((t or "").split())
    items = [norm(r["text"]) for r in queries.table(spark, sf, "benchmark").collect()]
    hold = {i for i, r in seen["substring_dedup"].items() if any(x in norm(r["text"]) for x in items)}
    gone = set(seen["substring_dedup"]) - set(seen["decontamination"])
    assert hold <= gone
    found = decontamination.find(spark.read.parquet(str(tmp_path / "substring_dedup")), queries.table(spark, sf, "benchmark"))
    assert gone == {r["doc_id"] for r in found.collect()}
    # 5: token ids decode to the texts
    last = seen["bpe"]
    assert set(last) == set(seen["decontamination"]) and all(r["round_trip"] for r in last.values())
    texts = bpe.decode(spark.read.parquet(str(tmp_path / "bpe")), queries.tokenizer_path())
    assert {r["doc_id"]: r["text"] for r in texts.collect()} == {i: r["text"] or "" for i, r in seen["decontamination"].items()}


def test_contract(spark, sf, odd_docs):
    assert [n for n, _ in pipeline.STAGES] == ["quality", "near_dedup", "substring_dedup", "decontamination", "bpe"]
    out = odd_docs
    for _, stage in pipeline.STAGES:  # nulls, empty texts, repeated rows, clashing columns
        out = stage(spark, out, sf)
    assert out.where(~F.col("round_trip")).count() == 0
    empty = odd_docs.limit(0)
    for _, stage in pipeline.STAGES:
        empty = stage(spark, empty, sf)
    assert empty.count() == 0


def test_workers_let_go_of_other_operators(spark):
    """The tokenizer and its words, some 200 MB a worker, stayed while near_dedup ran in the same workers."""
    path = queries.tokenizer_path()

    def holds(batches):
        for b in batches:
            yield pa.RecordBatch.from_pydict({"n": pa.array([len(bpe._coders)] * b.num_rows)})

    def loads(batches):
        bpe.coder(path)
        yield from holds(batches)

    def run(f, operator):
        return {r[0] for r in spark.range(0, 8, 1, 8).mapInArrow(support.lean(f, operator), "n long").collect()}

    assert run(loads, "bpe") == {1}
    assert run(holds, "near_copies") == {0}
    bpe.coder(path)
    assert list(support.lean(lambda batches: batches, "bpe")(iter(()))) == [] and bpe._coders
    assert list(support.lean(lambda batches: batches)(iter(()))) == [] and not bpe._coders
