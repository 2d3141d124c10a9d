import hashlib
import zlib

from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from basketflow.llm import chat_format, language_id
from basketflow.session import table

SF = "/root/testdata/sf0.01"


def test_held_out_accuracy_and_und(spark):
    docs = table(spark, SF, "documents")
    model = language_id.train(docs)
    odd = spark.createDataFrame([(10001, None, "en", "s"), (10002, "", "en", "s"), (10003, "123 *** \n", "en", "s"), (10004, "the and " * 50000, "xx", "s")], "doc_id long, text string, lang string, score string")
    rows = {r["doc_id"]: r for r in language_id.identify(odd, model).collect()}
    assert [rows[i]["lang_pred"] for i in (10001, 10002, 10003)] == ["und"] * 3 and rows[10004]["lang_pred"] == "en"
    assert all(0 <= r["score"] <= 1 for r in rows.values())
    got = language_id.identify(docs, model).withColumn("held_out", language_id.held_out(F.col("doc_id"))).collect()
    held = [r for r in got if r["held_out"]]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in got)
    assert sum(r["lang"] == r["lang_pred"] for r in held) / len(held) > 0.97


def test_prediction_does_not_read_labels(spark):
    docs = table(spark, SF, "documents")
    model = language_id.train(docs)
    a = {r["doc_id"]: r["lang_pred"] for r in language_id.identify(docs.select("doc_id", "text"), model).collect()}
    b = {r["doc_id"]: r["lang_pred"] for r in language_id.identify(docs, model).collect()}
    assert a == b


def test_every_label_is_learned_and_the_sample_stays_bounded(spark):
    rows = [(i, f"{'abcdefghijklmnopqrst'[i % 80 // 4] * 3}{'uvwx'[i % 4] * 4} " * 30, f"l{i % 80:02d}") for i in range(1600)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language_id.train(docs, at_most=800)
    learned = {lang for inside in model.inside.values() for lang in inside.classes}
    assert len(learned) > 64
    got = language_id.identify(docs, model).collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) / len(got) > 0.9


def test_no_labels(spark):
    docs = spark.createDataFrame([(1, "hello", None)], "doc_id long, text string, lang string")
    model = language_id.train(docs)
    assert language_id.identify(docs, model).first()["lang_pred"] == "und"
    assert language_id.identify(docs.limit(0), model).count() == 0


texts = st.text(alphabet=st.sampled_from(list("<|>\\endturnsay aé\n[]/")), max_size=40)


@settings(max_examples=300, deadline=None)
@given(st.lists(st.tuples(texts, texts), max_size=5))
def test_format_round_trip(turns):
    out = "".join(chat_format.format_turn(role, [{"type": "text", "text": text}])[0] for role, text in turns)
    assert chat_format.parse(out) == turns


def test_parts_are_flattened_in_order():
    parts = [{"type": "text", "text": "see "}, {"type": "image", "ref": "s3/x.png", "tokens": 64}, {"type": "text", "text": " <|image:0|> "}, {"type": "document", "ref": "d.pdf"}, {"type": "audio", "ref": "a.wav"}]
    text, span, seen = chat_format.format_turn("user", parts, number=3)
    assert [(a["number"], a["type"], a["tokens"]) for a in seen.attachments] == [(3, "image", 64), (4, "document", 512), (5, "audio", 128)]
    assert seen.expanded_tokens == 704
    assert text[span[0] : span[1]] == "see <|image:3|> <\\|image:0|> <|document:4|><|audio:5|>"


def brute(rows):
    by = {}
    for conv, turn, role, text in rows:
        by.setdefault(conv, []).append((turn, role or "", text or ""))
    out = {}
    for conv, turns in by.items():
        turns.sort()
        every = "".join(f"{r}\n{t}\n" for _, r, t in turns).encode()
        loss = "".join(t for _, r, t in turns if r == "assistant")
        out[conv] = (len(turns), hashlib.sha256(every).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest())
    return out


def test_digest_against_direct_reading(spark):
    df = table(spark, SF, "conversations").select("conv_id", "turn", "role", "text")
    odd = [(-1, 0, "user", "</s>[INST] ok [/INST]"), (-1, 1, "assistant", "</s>[INST] ok [/INST]"), (-2, 1, None, None), (-2, 1, None, None), (-3, 0, "assistant", "<|end|><\\|turn|>" * 3000)]
    rows = [tuple(r) for r in df.collect()] + odd
    got = {r["conv_id"]: tuple(r)[1:5] for r in chat_format.digest(chat_format.format_conversations(df.union(spark.createDataFrame(odd, df.schema)))).collect()}
    assert got == brute(rows)
    assert chat_format.digest(chat_format.format_conversations(df.limit(0))).count() == 0
