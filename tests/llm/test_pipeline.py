"""The pipeline's stages, each against brute force over its own input."""

import corpus_pipeline as pipeline
from cubeforge.llm import bpe, lines, mixing, simhash
from cubeforge.llm.shared import stored
from tests.conftest import SMALL
from tests.llm.test_text_ops import measures_of


def test_stages(spark):
    rows = spark.read.parquet(f"{SMALL}/documents.parquet")
    before = {r["doc_id"]: r for r in rows.collect()}
    for name, stage in pipeline.STAGES:
        out = stored(stage(spark, rows, SMALL), "stage")
        got = out.collect()
        if name != "bpe":
            assert out.columns == list(pipeline.COLUMNS)
        if name == "quality rules":
            kept = {r["doc_id"] for r in got}
            for i, r in before.items():
                m = measures_of(r["text"])
                if m[0] < 50 or 100 * m[4] > 50 * m[0]:
                    assert i not in kept
            assert all(r["text"] == before[r["doc_id"]]["text"] for r in got)
        elif name == "line dedup":
            assert len(got) == len(before)
            seen = set()
            for r in sorted(got, key=lambda r: r["doc_id"]):
                own = {lines.line_key(x) for x in r["text"].encode().split(b"\n")}
                own = {k for k in own if len(k.decode()) >= 10}
                assert not own & seen and r["n_chars"] == len(r["text"])
                seen |= own
        elif name == "simhash near-dedup":
            labels = simhash.near_duplicates(rows).collect()
            assert {r["doc_id"] for r in got} == {r["component_id"] for r in labels}
        elif name == "mixing":
            base = mixing.sized(rows)
            want = {r["doc_id"]: r["times"] for r in mixing.times_taken(base, mixing.thresholds(base)).collect()}
            assert sum(want.values()) == len(got) and all(sum(r["doc_id"] == i for r in got) == n for i, n in list(want.items())[:50])
        else:
            coder = bpe.Coder(bpe.default_path())
            texts = {i: r["text"] for i, r in before.items()}
            assert all(coder.decode(r["ids"]) == texts[r["doc_id"]] and r["n_tokens"] == len(r["ids"]) // 4 for r in got)
        rows, before = out, {r["doc_id"]: r for r in got}
    assert pipeline.run(spark, SMALL).count() == rows.count()


def test_stages_on_nulls_and_empty_tables(spark):
    """Each stage on null texts and ids, repeated rows, blank and long texts, columns of other names, and on no rows at all."""
    good = spark.read.parquet(f"{SMALL}/documents.parquet").where("doc_id < 40").select(*pipeline.COLUMNS).collect()
    odd = [(900, None, None, None, None), (901, "", "en", "s", 0), (902, " \n\t ", "en", None, 4), (None, good[0]["text"], "en", "s", 1), (903, "long text of words \n" * 9000, "en", "s", 180_000)]
    rows = spark.createDataFrame([*[tuple(r) for r in good], tuple(good[0]), *odd], "doc_id long, text string, lang string, source string, n_chars long")
    rows = rows.selectExpr("*", "1 as kept", "2 as n_lines", "'x' as __drops", "3 as h", "4 as times", "5 as probability")
    counts = {}
    for name, stage in pipeline.STAGES:
        out = stage(spark, rows, SMALL)
        assert stage(spark, rows.where("false"), SMALL).count() == 0
        if name != "bpe":
            assert out.columns == list(pipeline.COLUMNS)
        counts[name] = {}
        for r in out.select("doc_id").collect():
            counts[name][r[0]] = counts[name].get(r[0], 0) + 1
    first = good[0]["doc_id"]
    assert not {900, 901, 902, 903} & set(counts["quality rules"])  # under 50 words, or all of them repeated
    assert counts["line dedup"][first] == 2 and counts["line dedup"][None] == 1 and {900, 901, 902, 903} <= set(counts["line dedup"])
    assert counts["simhash near-dedup"][None] == 1 and 900 in counts["simhash near-dedup"] and not {901, 902} & set(counts["simhash near-dedup"])
    assert all(0 <= n <= 6 for n in counts["mixing"].values())
    assert counts["bpe"][first] == 2 and counts["bpe"][900] == counts["bpe"][901] == counts["bpe"][None] == 1
