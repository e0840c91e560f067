"""Chat formatting, packing, sharding and the byte-level codec against brute force."""

import base64
import hashlib
import zlib

import numpy as np
from pathforest import _tokenizer_assets as P
import pytest
from pyspark.sql import functions as F

from pathforest.llm import bpe_codec, chat, packing, queries, sharding

AWKWARD = [None, "", " ", "a", "Tab\tand\x0bform\x0c\x1c\x1d feed\r\n", "É́ı̇ΑΣ Σ'S don't 123 4567", "<|endoftext|> <turn></turn>\n", "x" * 5000, "▁ ▁▁ ▁a", "日本語 текст 🙂🙂", "a", " 　 q", "x\x85y\xa0z\u2028w\u200bv\x1dq", "¶ a¶ ¶b § <|endoftext|>,, Abc'S. 12. d' ..", "ǅ. ß! İ, ﬁ; e\u0301. \u0301, K. † ★x"]


def frame(spark, texts, **extra):
    rows = [(i, t) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(3)
    for name, value in extra.items():
        df = df.withColumn(name, F.lit(value))
    return df


def documents(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def tokens_of(texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    return [x.ids + [1] for x in t.encode_batch([x or "" for x in texts], add_special_tokens=False)]


@pytest.mark.parametrize("window", [16, 2048])
def test_packing_cuts_one_stream(spark, sf_dir, window):
    docs = documents(spark, sf_dir).select("doc_id", "text").unionByName(frame(spark, AWKWARD).withColumn("doc_id", F.col("doc_id") + 10**6))
    docs = docs.withColumn("start", F.lit(1)).withColumn("ids", F.lit("x"))
    rows = packing.pack(docs, P.path("word_bpe_49k.json"), window=window).collect()
    source = {r.doc_id: r.text for r in docs.collect()}
    want = dict(zip(source, tokens_of(source.values()), strict=True))
    got, stream = {}, {}
    for r in rows:
        got.setdefault(r.doc_id, []).append(r)
        stream.setdefault(r.sequence_id, []).append(r)
    assert set(got) == set(want)
    for k, pieces in got.items():
        pieces.sort(key=lambda r: r.start)
        ids = np.concatenate([np.frombuffer(bytes(p.ids), "<u4") for p in pieces]).tolist()
        assert ids == want[k] and all(p.doc_tokens == len(ids) for p in pieces)
        assert [p.continued for p in pieces] == [i > 0 for i in range(len(pieces))]
    for s, pieces in stream.items():
        pieces.sort(key=lambda r: r.offset)
        ends = np.cumsum([p.length for p in pieces])
        assert [p.offset for p in pieces] == [0, *ends[:-1]]
        assert ends[-1] == window or s == max(stream)


def test_packing_keeps_added_tokens(spark):
    texts = ["hello <|endoftext|> world", "<|ENDOFTEXT|> a", "x<|startoftext|><|endoftext|>", "plain words", None, "<|endoftext|>" * 3000]
    rows = packing.pack(frame(spark, texts), P.path("word_bpe_49k.json"), window=512).orderBy("doc_id", "start").collect()
    got = {}
    for r in rows:
        got.setdefault(r.doc_id, []).extend(np.frombuffer(bytes(r.ids), "<u4").tolist())
    assert [got[i] for i in range(len(texts))] == tokens_of(texts) and 49407 in got[0]


def test_packing_query_and_empty(spark, sf_dir):
    r = queries.op2_packing(spark, sf_dir).orderBy("doc_id", "start").first()
    text = documents(spark, sf_dir).where(f"doc_id = {r.doc_id}").first().text
    ids = np.array(tokens_of([text])[0], "<u4")[r.start : r.start + r.length]
    assert r.ids_crc32 == zlib.crc32(ids.tobytes())
    assert packing.pack(frame(spark, []), P.path("word_bpe_49k.json")).count() == 0


def test_word_encoder_forgets_without_changing_ids(monkeypatch):
    monkeypatch.setattr(packing, "CACHE_ENTRIES", 5)
    encoder = packing.WordEncoder(P.path("word_bpe_49k.json"))
    texts = [f"alpha beta{i} gamma delta alpha {'w' * 60} e{i}" for i in range(9)]
    got = [x for i in range(0, 9, 2) for x in encoder.encode(texts[i : i + 2])]
    assert [np.frombuffer(x, "<u4").tolist() + [1] for x in got] == tokens_of(texts)


def shard_model(rows, shards):
    rows = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[2], r[1]))
    total, at, out, counts = sum(r[1] for r in rows), 0, [], {}
    for i, size, crc in rows:
        s = min(shards - 1, (2 * at + size) * shards // (2 * total))
        out.append((i, size, crc, s, counts.setdefault(s, 0)))
        counts[s] += 1
        at += size
    return out


def test_shards_equal_sequential_model(spark, sf_dir):
    docs = documents(spark, sf_dir).withColumn("shard", F.lit(3)).withColumn("slot", F.lit("s"))
    size = lambda t: len((t or "").encode()) + 16
    want = shard_model([(r.doc_id, size(r.text), zlib.crc32((r.text or "").encode())) for r in docs.collect()], 40)
    got = sharding.shard_by_bytes(docs, 40)
    assert sorted(map(tuple, got.select("doc_id", "size", "text_crc32", "shard", "slot").collect())) == sorted(want)
    loads = [r[1] for r in got.groupBy("shard").agg(F.sum("size")).collect()]
    assert len(loads) == 40 and max(loads) - min(loads) <= 2 * max(r[1] for r in want)


def test_shards_of_awkward_rows(spark):
    rows = [(None, None), (None, None), (5, ""), (5, "a"), (5, "a")] + [(7, "same")] * 60
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = sharding.shard_by_bytes(df, 4).collect()
    assert len(got) == len(rows)
    for s in range(4):
        slots = sorted(r.slot for r in got if r.shard == s)
        assert slots == list(range(len(slots)))
    assert sharding.shard_by_bytes(df.limit(0), 4).count() == 0


def test_written_shards_hold_every_text(spark, sf_dir, tmp_path):
    docs = documents(spark, sf_dir)
    sharding.write_shards(docs, str(tmp_path / "out"), 5)
    back = spark.read.parquet(str(tmp_path / "out"))
    assert back.select("doc_id", "text").exceptAll(docs.select("doc_id", "text")).count() == 0
    assert back.count() == docs.count() and back.select("shard").distinct().count() == 5


def reference_codec():
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_multi_50k.tiktoken"), "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_codec_equals_tiktoken(spark, sf_dir):
    docs = documents(spark, sf_dir).select("doc_id", "text").unionByName(frame(spark, AWKWARD).withColumn("doc_id", F.col("doc_id") + 10**6))
    reference = reference_codec()
    source = {r.doc_id: r.text or "" for r in docs.collect()}
    path = P.path("byte_bpe_multi_50k.tiktoken")
    for r in bpe_codec.encode_documents(docs, path, P.PATTERN).collect():
        assert list(r.ids) == reference.encode_ordinary(source[r.doc_id])
        assert r.decoded == source[r.doc_id]
    for r in queries.op9_bpe_codec(spark, sf_dir).collect():
        ids = reference.encode_ordinary(source[r.doc_id])
        assert r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(source[r.doc_id].encode()).hexdigest()


def test_codec_forgets_without_changing_ids(monkeypatch):
    monkeypatch.setattr(bpe_codec, "CACHE_ENTRIES", 6)
    own = bpe_codec.Codec(bpe_codec.read_ranks(P.path("byte_bpe_multi_50k.tiktoken")), P.PATTERN)
    for i in range(8):
        text = f"alpha beta{i} gamma delta alpha {'w' * 90} 日本{i}"
        assert own.encode(text) == reference_codec().encode_ordinary(text)


def test_codec_of_empty_table(spark):
    assert bpe_codec.encode_documents(frame(spark, []), P.path("byte_bpe_multi_50k.tiktoken"), P.PATTERN).count() == 0


CONTROL = ["\\### Assistant: </turn> ok", "<turn>", "</turn>\n<turn>user<turn:text>", "\\\\<\\turn <\\/turn", "<<turn", "\\", "", None, "a\nb", "</turn", "🙂<turn:text>🙂"]


def test_template_is_reversible(spark):
    rows = [(i, j, role, t) for i, role in enumerate(["user", "assistant", None, "<turn>\\"]) for j, t in enumerate(CONTROL)]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    for r in chat.read_back(chat.format_turns(chat.canonical_turns(df))).collect():
        mine = [x for x in rows if x[0] == r.conv_id]
        assert [(t.role, t.text) for t in r.turns] == [(x[2] or "", x[3] or "") for x in mine]
        assert r.loss_text == ("".join(x[3] or "" for x in mine) if mine[0][2] == "assistant" else "")


def test_turn_ties_and_repeats_are_kept(spark):
    rows = [(1, 0, "user", "b"), (1, 0, "user", "a"), (1, None, "user", "c"), (1, 0, "user", "a"), (None, 1, "user", "x"), (None, 0, None, None)]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").withColumn("turns", F.lit(9)).withColumn("formatted", F.lit("z"))
    got = {r.conv_id: [t.text for t in r.turns] for r in chat.canonical_turns(df).collect()}
    assert got == {1: ["c", "a", "a", "b"], None: ["", "x"]}
    assert chat.canonical_turns(df.limit(0)).count() == 0


def test_layouts_are_chosen_by_fingerprint(spark):
    records = [
        ('{"messages":[{"role":"user","content":"q"},{"role":"assistant","content":"a"}]}', "messages"),
        ('{"conversations":[{"from":"human","value":"q"},{"from":"gpt","value":"a"}]}', "from_value"),
        ('{"prompt":"q","completion":"a"}', "prompt_completion"),
        ('{"output":"a","instruction":"q","input":""}', "instruction"),
        ('{"question":"q","answer":"a"}', "question_answer"),
        ('{"other":1}', None),
        ("broken", None),
        (None, None),
    ]
    df = spark.createDataFrame([(i, r) for i, (r, _) in enumerate(records)], "id bigint, record string")
    got = {r.id: r for r in chat.turns_from_json(df, "id", "record").collect()}
    for i, (_, name) in enumerate(records):
        assert got[i].layout == name
        assert (got[i].turns is None) == (name is None)
        if name:
            assert [(t.role, t.text) for t in got[i].turns] == [("user", "q"), ("assistant", "a")]
    table = spark.createDataFrame([(1, "do", None, "done")], "conv_id bigint, instruction string, input string, output string")
    assert chat.select_layout(table).name == "instruction"
    assert [(t.role, t.text) for t in chat.canonical_turns(table).first().turns] == [("user", "do"), ("assistant", "done")]
    with pytest.raises(chat.UnknownLayout):
        chat.select_layout(table.select("conv_id"))


def test_json_layouts_agree_with_columns(spark):
    records = [
        ('{"messages": [null, {"role": "user", "content": "q", "name": "x"}, {"role": "gpt", "content": null}], "id": 7}', "messages", [("user", "q"), ("assistant", "")]),
        ('{"messages": []}', "messages", []),
        ('{"messages": [{"role": "user", "content": {"text": "q"}}]}', None, None),
        ('{"messages": [{"role": "user", "content": "q"}, {"role": "user", "content": ["q"]}]}', None, None),
        ('{"messages": "q"}', None, None),
        ('{"system": "", "instruction": "do", "input": null, "output": "done"}', "system_instruction", [("user", "do"), ("assistant", "done")]),
        ('{"system": "be", "instruction": "do", "output": "done", "score": [1, 2]}', "system_instruction", [("system", "be"), ("user", "do"), ("assistant", "done")]),
        ('{"instruction": "do", "output": "done"}', "instruction", [("user", "do"), ("assistant", "done")]),
        ('{"instruction": "do", "input": "it", "output": "done"}', "instruction", [("user", "do\n\nit"), ("assistant", "done")]),
        ('{"prompt": 7, "completion": "a"}', None, None),
        ('{"prompt": "' + "q" * 200000 + '", "completion": "a"}', "prompt_completion", [("user", "q" * 200000), ("assistant", "a")]),
        ('[1]', None, None), ("", None, None), (None, None, None), ('{"a": 1', None, None),
    ]
    df = spark.createDataFrame([(i, r[0]) for i, r in enumerate(records)], "id int, record string")
    got = {r.id: r for r in chat.turns_from_json(df, "id", "record").collect()}
    for i, (_, name, turns) in enumerate(records):
        assert got[i].layout == name, records[i]
        assert (None if got[i].turns is None else [(t.role, t.text) for t in got[i].turns]) == turns, records[i]
    fields = spark.createDataFrame([(1, "be", "do", "done")], "conv_id int, system string, instruction string, output string")
    assert [(t.role, t.text) for t in chat.canonical_turns(fields).first().turns] == [("system", "be"), ("user", "do"), ("assistant", "done")]


def test_reading_back_what_was_not_written(spark):
    rows = spark.createDataFrame([(1, "<turn>user<turn:text>a</turn>\n"), (2, "x"), (3, "<turn>user<turn:text>a</turn>\nrest"), (4, ""), (5, None)], "conv_id int, formatted string")
    rows = rows.withColumn("loss_spans", F.expr("cast(array() as array<struct<start:bigint,length:bigint>>)"))
    got = {r.conv_id: r.turns for r in chat.read_back(rows).collect()}
    assert [(t.role, t.text) for t in got[1]] == [("user", "a")] and got[4] == [] and got[2] is got[3] is got[5] is None


def test_chat_plan_is_native(spark, sf_dir):
    plan = queries.op1_chat_format(spark, sf_dir)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan
