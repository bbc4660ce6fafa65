"""The pipeline: whole runs against brute force, stage by stage, on awkward rows."""

import random
import re

import pytest
from pyspark.sql import functions as F
from test_dedup import brute_components, brute_contamination

import corpus_pipeline as P
from colocate.llm import piece_sampling, quality

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """Documents with copies, near copies, benchmark passages, junk, empty and very long texts, ties and repeated rows."""
    random.seed(21)
    words = ["".join(random.choice("abcdefgh") for _ in range(random.randint(2, 7))) for _ in range(200)]
    say = lambda n: " ".join(random.choice(words) for _ in range(n))
    items = [(k, say(n)) for k, n in enumerate((20, 40, 5))] + [(7, None), (8, "")]
    rows = []
    for k in range(60):
        text = say(random.randint(30, 120))
        rows.append((k, text))
        if k % 4 == 0:
            rows.append((100 + k, text.replace(" ", "\n", 2)))
        if k % 5 == 0:
            cut = text.split()
            cut[3] = "other"
            rows.append((200 + k, " ".join([*cut, "tail"])))
        if k % 7 == 0:
            rows.append((300 + k, say(20) + " " + items[k % 2][1] + " " + say(20)))
    rows += [(400 + k, "### $$$ 0000 " * random.randint(3, 9)) for k in range(40)]
    rows += [(500, None), (501, ""), (502, " \t"), (503, say(30_000)), (0, rows[0][1])]
    path = str(tmp_path_factory.mktemp("pipeline"))
    documents = spark.createDataFrame([(i, t, "en" if (i or 0) % 3 else None, "s", None if (i or 0) % 2 else len(t or "")) for i, t in rows], SCHEMA)
    documents.coalesce(2).write.parquet(f"{path}/documents.parquet")
    marks = [(i, int(i < 400)) for i, _ in rows if i is not None and i % 2 == 0] + [(None, 1), (1, 5), (3, None)]
    spark.createDataFrame([(i, q, 0) for i, q in marks], "doc_id long, quality int, toxic int").coalesce(1).write.parquet(f"{path}/labels.parquet")
    spark.createDataFrame(items, "item_id long, text string").coalesce(1).write.parquet(f"{path}/benchmark.parquet")
    return path, items


def rows_of(df):
    return sorted(((r.doc_id, r.text) for r in df.collect()), key=str)


def test_whole_run_against_brute_force(spark, folder):
    path, items = folder
    docs, labels = (spark.read.parquet(f"{path}/{t}.parquet") for t in ("documents", "labels"))
    good = {(r.doc_id, r.keep) for r in quality.quality(docs, labels).collect()}
    at = sorted(rows_of(docs), key=lambda r: r[0])
    kept = P.keep_quality(spark, docs, path)
    want = [r for r in at if (r[0], True) in good]
    assert sum(r[0] < 400 for r in at) - sum(r[0] < 400 for r in want) == 0 and not any(400 <= r[0] < 440 for r in want)
    assert rows_of(kept) == sorted(want, key=str)

    first = {}
    for i, t in want:
        first.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", t or ""), i)
    want = [(i, t) for i, t in want if first[re.sub(r"[\x20\x09-\x0D]+", " ", t or "")] == i]
    kept = P.keep_first_copies(spark, kept, path)
    assert rows_of(kept) == sorted(want, key=str)

    same = brute_components([t for _, t in want])
    roots = [k for k, (_, _, root) in enumerate(same) if want[root][0] == want[k][0]]  # a repeated row stays beside its like
    assert 0 < len(roots) < len(want)
    want = [want[k] for k in roots]
    kept = P.keep_one_of_similar(spark, kept, path)
    assert rows_of(kept) == sorted(want, key=str)

    dirty = {want[r[0]][0] for r in brute_contamination([t for _, t in want], items) if r[5]}
    assert dirty
    want = [r for r in want if r[0] not in dirty]
    kept = P.keep_uncontaminated(spark, kept, path)
    assert rows_of(kept) == sorted(want, key=str)

    done, pieces = P.run(spark, path).collect(), piece_sampling.load_pieces()
    by = {}
    for r in sorted(done, key=lambda r: (r.doc_id, r.draw)):
        by.setdefault(r.doc_id, []).append(r)
    texts = dict(want)
    assert set(by) == set(texts)
    for i, draws in by.items():
        draws = draws[:: 2 if i == 0 else 1]
        assert [r.draw for r in draws] == list(range(1, len(draws) + 1)) and len({bytes(r.ids) for r in draws}) == len(draws) <= 2
        assert all(piece_sampling.decode(piece_sampling.unpack_ids(r.ids), pieces) == (texts[i] or "") for r in draws)
        assert len(draws) == 2 or len(texts[i] or "") < 3


def test_stages_on_null_ids_clashing_names_and_empty_tables(spark, folder):
    path, _ = folder
    some = spark.createDataFrame([(None, "a text without an id, and some words"), (None, None), (3, "three words here"), (3, "three words here"), (4, "three  words here")], "doc_id long, text string")
    some = some.select("*", F.lit("en").alias("lang"), F.lit(None).cast("string").alias("source"), F.lit(1).cast("long").alias("n_chars"), F.lit("x").alias("TEXT"), F.lit(0).alias("Doc_Id"))
    for name, stage in P.STAGES:
        out = stage(spark, some, path)
        assert stage(spark, some.limit(0), path).count() == 0, name
        if name != "piece_sampling":
            assert out.columns == some.columns, name
            left = [(r[0], r[1]) for r in out.collect()]
            assert set(left) <= {(None, None), (None, "a text without an id, and some words"), (3, "three words here"), (4, "three  words here")}
            if name in ("exact_dedup", "near_duplicates"):
                assert sorted(i for i, _ in left if i is not None) == [3, 3] and (4, "three  words here") not in left
        else:
            assert {r.doc_id for r in out.collect()} == {None, 3, 4}
