"""The stages and the whole of the corpus pipeline, on tables with null and repeated ids."""

import random
from collections import Counter

import corpus_pipeline
from hopmatch.llm import decontaminate, near_dedup

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
DICE = random.Random(8)
TEXTS = [" ".join(f"{DICE.choice('abcdefgh')}{DICE.randrange(500)}" for _ in range(60)) for _ in range(8)]
LEAK, OTHER = (" ".join(f"{c}{k}" for k in range(30)) for c in "qr")
ROWS = [
    (1, TEXTS[0]), (1, TEXTS[0]), (1, TEXTS[1]), (None, TEXTS[0]),  # three copies, and another text of the same id
    (None, TEXTS[2]), (None, TEXTS[2] + " more"), (9, TEXTS[3]), (4, TEXTS[3]), (4, TEXTS[3]),
    (None, TEXTS[4] + " " + LEAK), (7, TEXTS[5] + " " + OTHER), (7, TEXTS[6]), (None, None), (None, ""), (12, TEXTS[7]),
]
ITEMS = [(None, LEAK), (5, OTHER), (5, "none of these words"), (None, None)]


def docs(spark, rows=ROWS):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], DOCS).repartition(3)


def items(spark):
    return spark.createDataFrame(ITEMS, "item_id long, text string")


def counted(df):
    return Counter((r["doc_id"], r["text"]) for r in df.collect())


ONCE = Counter([(1, TEXTS[0]), (1, TEXTS[1]), (4, TEXTS[3]), ROWS[9], ROWS[10], ROWS[11], ROWS[12], ROWS[13], ROWS[14]])


def test_one_of_each(spark):
    got = counted(near_dedup.keep_one_of_each(docs(spark)))
    # either of the two null ids may be the first of its group
    null = {t for i, t in got if i is None and t} - {ROWS[9][1]}
    assert len(null) == 1 and null < {TEXTS[2], TEXTS[2] + " more"}
    assert got == ONCE + Counter([(None, null.pop())])


def test_leaks_of_null_and_repeated_ids(spark):
    assert {tuple(r) for r in decontaminate.contaminated(docs(spark), items(spark)).collect()} == {(None, None, 26, 26), (7, 5, 26, 26)}
    assert counted(decontaminate.drop_contaminated(docs(spark), items(spark))) == Counter(ROWS) - Counter([ROWS[9], ROWS[10]])


def test_stages_and_run(spark, tmp_path):
    labels = spark.createDataFrame([(i, 1, 0) for i in (1, 4, 7, 9, 12)], "doc_id long, quality int, toxic int")
    for name, df in (("documents", docs(spark)), ("benchmark", items(spark)), ("labels", labels)):
        df.write.parquet(f"{tmp_path}/{name}.parquet")
    stages, d = dict(corpus_pipeline.STAGES), spark.read.parquet(f"{tmp_path}/documents.parquet")
    assert counted(stages["toxicity"](spark, d, str(tmp_path))) == Counter(ROWS)
    kept = stages["near_dedup"](spark, d, str(tmp_path)).cache()
    assert sum(counted(kept).values()) == 10 and ONCE <= counted(kept)
    clean = stages["decontamination"](spark, kept, str(tmp_path)).cache()
    assert counted(clean) == counted(kept) - Counter([ROWS[9], ROWS[10]])
    mixed = stages["mixing"](spark, clean, str(tmp_path)).cache()
    assert set(counted(mixed)) <= set(counted(clean)) and max(counted(mixed).values()) <= 3
    assert stages["token_output"](spark, mixed, str(tmp_path)).count() == mixed.count()
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == mixed.count()
