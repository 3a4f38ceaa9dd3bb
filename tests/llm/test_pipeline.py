"""The corpus pipeline's stages, each judged on its own input by brute force."""

import re
from collections import Counter

import corpus_pipeline as P
import pytest

from pulsegraph.llm import token_output, toxicity

from .test_operators import brute_contamination, brute_near, stream_of

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def made(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = {"documents": docs.cache()}
    for name, stage in P.STAGES:
        docs = stage(spark, docs, SF).cache()
        out[name] = docs
    return out


def pairs(df):
    return [(r["doc_id"], r["text"]) for r in df.collect()]


def test_stages_are_in_order_and_keep_columns(made):
    assert [n for n, _ in P.STAGES] == ["toxicity", "near_dedup", "decontamination", "mixing", "token_output"]
    for name in ("toxicity", "near_dedup", "decontamination", "mixing"):
        assert made[name].columns == made["documents"].columns


def test_toxicity_drops_what_it_rejects(spark, made):
    docs = made["documents"]
    model = toxicity.fit_toxicity(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    low = {r["doc_id"] for r in toxicity.score_toxicity(docs, model).where("score < 0.5").collect()}
    assert {i for i, _ in pairs(made["toxicity"])} == low and 0.8 < len(low) / docs.count() < 1


def test_one_document_of_each_group_stays(made):
    want = {c for _, _, c in brute_near(pairs(made["toxicity"]), 5)}
    got = [i for i, _ in pairs(made["near_dedup"])]
    assert sorted(got) == sorted(want)


def test_contaminated_documents_go(spark, made):
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    before = pairs(made["near_dedup"])
    clean = {d for d, n, hit, _ in brute_contamination(before, items) if not (hit and 20 * hit >= n)}
    assert sorted(i for i, _ in pairs(made["decontamination"])) == sorted(clean) and len(clean) < len(before)


def test_mix_takes_whole_documents(made):
    before, after = Counter(pairs(made["decontamination"])), Counter(pairs(made["mixing"]))
    assert set(after) <= set(before) and max(after.values()) <= 2
    words = lambda c: sum(len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) * n for (_, t), n in c.items())
    assert abs(words(after) / words(before) - 1.5) < 0.02


def test_tokens_decode_to_the_mix(made):
    rows = made["token_output"].collect()
    enc = token_output.encoder(token_output.read_vocabulary())
    texts, part = Counter(), []
    for t in stream_of(rows).tolist():
        if t == token_output.END:
            texts[enc.decode(part)] += 1
            part = []
        else:
            part.append(t)
    assert texts == Counter(t for _, t in pairs(made["mixing"]))


@pytest.mark.parametrize("full", [True, False])
def test_stages_take_odd_rows_and_empty_tables(spark, full):
    from .test_operators import ODD, documents

    docs = documents(spark, ODD if full else [])
    for name, stage in P.STAGES:
        docs = stage(spark, docs, "/root/testdata/sf0.001").cache()
        if name == "token_output":
            assert (docs.count() > 0) == full
        else:
            assert docs.columns == documents(spark, []).columns
            assert (docs.count() > 0) == full


#: names that operators give to columns of their own, now or before
HELPERS = (
    "row mark turn bad_id bad_mark cut cut_id cut_mark raw part order copy to drawn block place size source_size target plan_source plan_blocks plan_shards plan_part "
    "plan_cut plan_target id component component_id kept values n_shingles d1 d2 spans items n_words n_hit segment ordinal label tile family bin alone score shard slot "
    "tie nth start n_tokens ids tokens piece _source _block _mix_shard _mix_copy _plan_source _kept _turn _bad_id _mark _cut line words pos gram print first count blocks"
).split()


def test_columns_of_any_name_pass_through(spark):
    """Every helper's name as a column of the caller, with a value that tells the row: stages keep both and decide alike."""
    from pyspark.sql import functions as F

    from pulsegraph.llm.line_dedup import dedup_lines

    plain = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    plain = plain.unionByName(plain.limit(20)).unionByName(plain.limit(1).withColumn("doc_id", F.lit(None).cast("long")))
    clashing = plain.select("*", *[F.concat(F.lit(f"{n}:"), F.col("doc_id").cast("string")).alias(n) for n in HELPERS])
    for name, stage in [*P.STAGES[:-1], ("lines", lambda s, d, _: dedup_lines(d))]:
        want = Counter((r["doc_id"], r["text"]) for r in stage(spark, plain, "/root/testdata/sf0.001").collect())
        got = stage(spark, clashing, "/root/testdata/sf0.001")
        assert got.columns[: len(clashing.columns)] == clashing.columns, name
        rows = got.collect()
        assert Counter((r["doc_id"], r["text"]) for r in rows) == want, name
        assert all(r[n] == (None if r["doc_id"] is None else f"{n}:{r['doc_id']}") for r in rows for n in HELPERS), name
    last = [sorted(map(repr, P.STAGES[-1][1](spark, d, "").select("slot", "tokens").collect())) for d in (plain, clashing)]
    assert last[0] == last[1]


def test_results_can_free_their_disk(spark, tmp_path, monkeypatch):
    """After release() nothing of an operator is left in the shared folder or among the held tables."""
    from pulsegraph.llm import common, line_dedup, near_dedup, pii

    monkeypatch.setattr(common, "scratch_dir", lambda _: f"file://{tmp_path}")
    held = lambda: set(spark.sparkContext._jsc.getPersistentRDDs().keySet())
    before = held()
    for query in (near_dedup.op7_near_dedup, line_dedup.op9_line_dedup, pii.op5_pii):
        found = query(spark, "/root/testdata/sf0.001")
        assert found.count() and list(tmp_path.iterdir())
        common.release(found)
        assert not list(tmp_path.iterdir()) and held() <= before


def test_a_cluster_without_shared_folder_is_an_error():
    from types import SimpleNamespace

    from pulsegraph.llm import common

    context = SimpleNamespace(getCheckpointDir=lambda: None, master="spark://somewhere")
    with pytest.raises(RuntimeError):
        common.scratch_dir(SimpleNamespace(conf=SimpleNamespace(get=lambda *_: None), sparkContext=context))
    context.getCheckpointDir = lambda: "store://folder"
    assert common.scratch_dir(SimpleNamespace(conf=SimpleNamespace(get=lambda *_: None), sparkContext=context)).startswith("store://folder")
