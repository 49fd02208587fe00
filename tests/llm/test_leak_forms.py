"""Copies of items with other names at sentence starts, values of other lengths, and items of few words or many slots."""

from sigmatch.llm import decontaminate

ITEMS = [
    (0, "Anna has 12 apples. Anna buys 7 more. How many apples does Anna have?"),
    (1, "A boat sails from Paris to the old mill with 25 barrels of salt and comes back from Paris with nothing"),
    (2, "Which river divides Vienna"),
    (3, "Rome 12 km Oslo 7 kg Bonn 3 lb Kiel 8 oz Graz 5 ft"),
]
DOCS = [
    (0, "Ben has 30 apples. Ben buys 4 more. How many apples does Ben have?"),
    (1, "first a boat sails from New York to the old mill with twenty five barrels of salt and comes back from New York with nothing"),
    (2, "she asked which river divides Vienna and left"),
    (3, "a table: Rome 12 km Oslo 7 kg Bonn 3 lb Kiel 8 oz Graz 5 ft and so on"),
    (4, "Which river divides the two towns that we saw. Ben has apples. How many more does he want?"),
    (5, "Bern 1 km Lyon 2 kg Turin 9 lb Ulm 4 oz Metz 6 ft"),
]


def test_forms_of_copies(spark):
    docs, items = spark.createDataFrame(DOCS, "doc_id long, text string"), spark.createDataFrame(ITEMS, "item_id long, text string")
    got = {(r.doc_id, r.item_id): r for r in decontaminate.find_leaks(docs, items).collect()}
    assert set(got) == {(i, i) for i in range(4)}
    assert got[0, 0].reparameterised and got[1, 1].reparameterised and not got[2, 2].reparameterised
    assert got[0, 0].inconsistent == 0 and got[1, 1].inconsistent == 0


def test_texts_go_to_python_in_small_batches(spark, monkeypatch):
    docs, items = spark.createDataFrame(DOCS, "doc_id long, text string"), spark.createDataFrame(ITEMS, "item_id long, text string")
    seen, stage = [], decontaminate.stage
    monkeypatch.setattr(decontaminate, "stage", lambda df: seen.append(int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch"))) or stage(df))
    decontaminate.find_leaks(docs, items)
    assert max(seen[:2]) <= 500 and decontaminate.Canon.limit <= 100_000
