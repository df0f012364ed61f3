import random
import uuid

import pytest

import corpus_pipeline as p
from boxpath.llm import common
from boxpath.llm.common import materialise, settle, tidy, worker_state


def test_stages_on_a_small_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(60)
    extra = spark.createDataFrame([(10_001, None, "en", "s", 0), (10_002, "123 !!", "en", "s", 6)], docs.schema)
    now, seen = docs.unionByName(extra), []
    for name, stage in p.STAGES:
        now = materialise(stage(spark, now, sf), name)
        seen.append({r["doc_id"] for r in now.select("doc_id").collect()})
        if name != p.STAGES[-1][0]:
            assert set(now.columns) == set(docs.columns)
    assert not {10_001, 10_002} & seen[0]
    assert all(b <= a for a, b in zip(seen, seen[1:])) and seen[-1] == seen[-2]
    assert len(seen[0]) == 60


SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def test_language_stage_judges_rows_by_their_own_text(spark, sf):
    rows = [(k, "some words of a text here", "en", "s", 25) for k in range(20)]
    rows += [(None, "no number but words", "en", "s", 19), (None, "12 !", "en", "s", 4), (None, None, "en", "s", 0), (3, None, "en", "s", 0), (3, "99", "en", "s", 2)]
    kept = p.identify_language(spark, spark.createDataFrame(rows, SCHEMA), sf).collect()
    assert sorted((tuple(r) for r in kept), key=str) == sorted(rows[:21], key=str)


def test_language_stage_keeps_documents_when_no_language_was_learned(spark, sf):
    rows = [(k, "some words of a text here", None, "s", 25) for k in range(8)] + [(8, "12 !", None, "s", 4), (9, None, None, "s", 0)]
    kept = p.identify_language(spark, spark.createDataFrame(rows, SCHEMA), sf).collect()
    assert sorted(r["doc_id"] for r in kept) == list(range(8))


def test_planted_cases_leave_at_their_stage_and_clean_documents_stay(spark, sf):
    rng = random.Random(4)
    words = lambda n: " ".join("".join(rng.choices("abcdefghijklmnop", k=rng.randint(3, 9))) for _ in range(n))
    item = max((r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()), key=len)
    passage, long_ = words(60), words(3000)
    near = words(200).split()
    changed = near[:100] + ["other"] + near[101:]
    texts = {1: " ".join(near), 2: " ".join(near), 3: " ".join(changed), 4: f"{words(80)} {passage} {words(80)}", 5: f"{words(90)} {passage} {words(70)}", 6: f"{words(60)} {item} {words(60)}", 7: words(50), 8: long_, 9: words(40), 10: words(5)}
    now = spark.createDataFrame([(k, t, "en", "s", len(t)) for k, t in texts.items()] + [(None, words(30), "en", "s", 1), (20, "", "en", "s", 0)], SCHEMA)
    kept = []
    for name, stage in p.STAGES:
        now = materialise(stage(spark, now, sf), name)
        kept.append({r["doc_id"]: r["text"] for r in now.collect()} if name != p.STAGES[-1][0] else {r["doc_id"] for r in now.collect()})
    language, unique, trimmed, clean, packed = kept
    assert set(language) == {None, *texts}
    assert set(unique) == {None, *texts} - {2, 3}
    assert set(trimmed) == set(unique) and passage in trimmed[4] and passage not in trimmed[5]
    assert all(trimmed[k] == t for k, t in unique.items() if k != 5) and len(trimmed[5].split()) == 160
    assert set(clean) == set(trimmed) - {6} and packed == set(clean)


@pytest.mark.parametrize("empty", [True, False])
def test_stages_pass_an_empty_table_on(spark, sf, empty):
    now = spark.createDataFrame([] if empty else [(1, None, None, None, None), (None, "", None, None, None)], SCHEMA)
    for name, stage in p.STAGES:
        now = materialise(stage(spark, now, sf), name)
        assert now.count() == 0


def test_stages_leave_only_the_tables_they_still_read(spark, sf, tmp_path, monkeypatch):
    folder = str(tmp_path)
    monkeypatch.setattr(common, "shared_dir", lambda spark: f"{folder}/boxpath-{uuid.uuid4().hex}")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for stage, stays in ((p.drop_near_duplicates, ["gone"]), (p.remove_repeated_passages, ["gone", "spans"])):
        assert stage(spark, docs, sf).count() > 0
        assert sorted(x.name for x in tmp_path.glob("*/*") if not x.name.startswith(".")) == stays


def test_a_worker_keeps_no_state_of_another_operators_tasks():
    def task(owner):
        def run(batches):
            held.append(worker_state("a cache of " + owner, list))
            yield from batches

        run.__module__ = owner
        return list(tidy(run)([1, 2]))

    held, refs = [], []
    for owner in ("packing", "packing", "ngram_join", "packing"):
        assert task(owner) == [1, 2]
        refs.append(id(held[-1]))
    assert refs[0] == refs[1] and refs[3] not in refs[:3]


def test_executors_collect_their_garbage(spark):
    beans = lambda: spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
    whole = lambda: max(b.getCollectionCount() for b in beans() if "Old" in b.getName() or "MarkSweep" in b.getName())
    settle(spark)
    before = whole()
    settle(spark)  # a moment later: not again
    assert whole() == before
    settle(spark, 0)
    assert whole() > before
