"""What Python workers of an executor hold, beside a JVM that has grown."""

from spangraph.llm import best_fit_packing, common, source_mixing, tokens
from spangraph.llm.queries import vocabulary


def test_freed_memory_goes_back_while_a_task_runs(monkeypatch):
    given = []
    monkeypatch.setattr(common, "give_back", lambda: given.append(1))
    run = common.lean(lambda batches: iter(batches), vocabulary=True)
    seen = [(x, len(given)) for x in run(iter(range(3 * common.BETWEEN)))]
    assert [x for x, _ in seen] == list(range(3 * common.BETWEEN))
    assert seen[-1][1] == 2 and len(given) == 4


def test_an_encoder_takes_on_a_lesser_memory(monkeypatch):
    monkeypatch.setattr(tokens, "_encoders", {})
    path = vocabulary("word_bpe_49k.json")
    assert tokens.encoder(path, 500).memory == 500
    assert tokens.encoder(path, 100) is tokens.encoder(path, 100) and tokens.encoder(path, 100).memory == 100


def test_pieces_in_order_are_those_of_packing_alone(spark, monkeypatch):
    docs = spark.createDataFrame([(k, " ".join(f"word{k * j}" for j in range(k))) for k in range(60)], "doc_id long, text string")
    placed = docs.selectExpr("*", "0L AS place_file", "doc_id AS place_row")
    asked, pieces = [], best_fit_packing.pieces
    monkeypatch.setattr(best_fit_packing, "pieces", lambda *a: asked.append(a[6:]) or pieces(*a))
    columns = ["doc_id", "piece", "start", "length", "ids_crc32"]
    path = vocabulary("word_bpe_49k.json")
    rows = [sorted(pack(df, path, size=256).select(*columns).collect()) for pack, df in ((best_fit_packing.packed, docs), (best_fit_packing.packed_in_order, placed))]
    assert rows[0] == rows[1] and len(rows[0]) >= 60
    assert asked == [(), (best_fit_packing.PIECES_KNOWN_IN_ORDER,)]


def test_mixing_starts_no_python_workers(spark, monkeypatch):
    docs = spark.createDataFrame([(k, "ab"[k % 2]) for k in range(200)], "doc_id long, source string")
    docs = common.settle(docs)
    made, create = [], type(spark).createDataFrame
    monkeypatch.setattr(type(spark), "createDataFrame", lambda self, *a, **b: (out := create(self, *a, **b), made.append(out))[0])
    assert source_mixing.mixed(docs).count() == 200
    assert len(made) == 2
    assert all("ExistingRDD" not in df._jdf.queryExecution().executedPlan().toString() for df in made)
