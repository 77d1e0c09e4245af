"""Language ID: languages with few documents, and texts without letters."""

import zlib

import numpy as np

from graphletlab.llm import language_id


def test_a_language_with_calibration_rows_alone_gets_a_model(spark):
    part = lambda i: zlib.crc32(str(i).encode()) % 5
    rare = [i for i in range(1000, 1100) if part(i) == 1][:3]
    rows = [(i, "the other thing on her ring " * 8, "en") for i in range(60)] + [(i, "жук ежик нож лужа " * 8, "ru") for i in rare] + [(2000, "ежик жук", None)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    model = language_id.train(docs)
    assert model.languages == ["en", "ru"] and np.isfinite(model.limits[0]) and np.isinf(model.limits[1])
    got = {r["doc_id"]: r["lang_pred"] for r in language_id.predict(docs, model).collect()}
    assert {got[i] for i in (*rare, 2000)} == {"ru"} and {got[i] for i in range(60)} == {"en"}


def test_number_signs_are_no_letters(spark):
    assert language_id.words_of("² ½ ① 12 _") == [] and language_id.words_of("x² Ⅳa ñ") == ["x", "a", "ñ"]
    docs = spark.createDataFrame([(i, "the other thing on her ring " * 8, "en") for i in range(60)] + [(100, "² ½ ① 12", "en")], "doc_id bigint, text string, lang string")
    got = {r["doc_id"]: r["lang_pred"] for r in language_id.predict(docs, language_id.train(docs.where("doc_id < 100"))).collect()}
    assert got[100] == "und" and got[0] == "en"
