"""Nulls, empty and long texts, repeated rows, empty tables, clashing columns; and the parts on their own."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from livejoin.llm import chat, decontam, graph, license, linededup, neardup, packing, pii, quality, registry, store, tiff, toxicity

DOC = "doc_id long, text string, lang string, source string, n_chars long, keys string, spans string"
LONG = " ".join(f"word{k}" for k in range(30000))
ROWS = [(1, None), (2, ""), (3, "   \n\t"), (4, "one"), (5, "one"), (5, "one"), (6, LONG), (7, LONG + " end"), (None, "two words"), (8, "ein ß – zwei 日本"), (9, "\x00 a\x00b"), (10, "line\nline\n\nother")]


@pytest.fixture()
def docs(spark):
    return spark.createDataFrame([(k, t, "en", f"src{n % 3}", len(t or ""), "x", "y") for n, (k, t) in enumerate(ROWS)], DOC)


@pytest.fixture()
def labels(spark):
    return spark.createDataFrame([(k, k % 2, None if k == 3 else 1 - k % 2) for k in range(1, 9)], "doc_id long, quality int, toxic int")


def test_all_operators_take_odd_rows(spark, docs, labels):
    bench = spark.createDataFrame([(1, "one"), (2, None), (3, ""), (4, " ".join(f"word{k}" for k in range(100, 130)))], "item_id long, text string")
    for table in (docs, docs.limit(0)):
        n = table.count()
        assert neardup.near_duplicates(table, size=2).count() == n
        assert decontam.digest(decontam.contamination(table, bench)).count() == n
        assert decontam.contamination(table, bench.limit(0)).where(F.size("items") > 0).isEmpty()
        assert license.digest(license.license_spans(table)).count() == n
        assert linededup.remove_boilerplate(table, 2).count() == n
        assert tiff.digest(tiff.store_texts(table)).count() == n
        assert pii.digest(pii.personal_data(table)).count() == n
        for found in (quality.quality_scores(table, labels), toxicity.toxicity(table, labels), quality.quality_scores(table, labels.limit(0))):
            rows = found.collect()
            assert len(rows) == n and all(0 <= r.score <= 1 for r in rows)
        pieces = packing.pack_documents(table, registry.tokenizer_path()).collect()
        assert len(pieces) >= n and all(0 < r.length <= 2048 for r in pieces)


def test_near_duplicate_details(spark, docs):
    got = {r.doc_id: r for r in neardup.near_duplicates(docs, size=2).collect()}
    assert (got[1].n_shingles, got[4].n_shingles, got[6].n_shingles) == (0, 1, 29999)
    assert {k: got[k].component_id for k in (1, 2, 4, 5, 6, 7)} == {1: 1, 2: 2, 4: 4, 5: 4, 6: 6, 7: 6}


def test_near_duplicates_by_brute_force(spark):
    r = random.Random(4)
    base = [[f"w{r.randrange(400)}" for _ in range(60)] for _ in range(6)]
    texts = []
    for k in range(160):
        words = list(r.choice(base))
        for _ in range(r.choice([0, 1, 2, 3, 4, 6, 9])):
            words[r.randrange(60)] = f"n{r.randrange(10**6)}"
        texts.append(" ".join(words))
    sets = [set(zip(t.split(), t.split()[1:], strict=False)) for t in texts]
    parent = list(range(len(texts)))

    def top(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(texts)):
        for b in range(a):
            if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((top(a), top(b)))
                parent[y] = x
    table = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert {r.doc_id: r.component_id for r in neardup.near_duplicates(table, size=2).collect()} == {k: top(k) for k in range(len(texts))}


def test_components(spark):
    path = [(k, k + 1) for k in range(40)] + [(100, 102), (102, 101), (7, 7)]
    random.Random(1).shuffle(path)
    got = {r.id: r.label for r in graph.components(spark.createDataFrame(path, "a long, b long")).collect()}
    assert got == {**{k: 0 for k in range(41)}, 100: 100, 101: 100, 102: 100}
    assert graph.components(spark.createDataFrame([], "a long, b long")).isEmpty()
    assert store.materialise(spark.range(3)).count() == 3


def test_contamination_in_blocks_and_removal(spark):
    text = " ".join(f"w{k}" for k in range(40))
    docs = spark.createDataFrame([(1, "x " + text + " y"), (2, "clean"), (3, None)], "doc_id long, text string")
    bench = spark.createDataFrame([(k, " ".join(f"w{j}" for j in range(k, k + 12))) for k in range(0, 28, 4)], "item_id long, text string")
    whole = decontam.digest(decontam.contamination(docs, bench)).orderBy("doc_id").collect()
    assert decontam.digest(decontam.contamination(docs, bench, block_bytes=300)).orderBy("doc_id").collect() == whole
    assert [(r.n_words, r.n_hit, r.n_items) for r in whole] == [(42, 36, 7), (1, 0, 0), (0, 0, 0)]
    odd = docs.unionByName(docs.limit(0)).withColumns({"__id": F.lit(7), "spans": F.lit("s"), "n_hit": F.lit(1)})
    odd = odd.unionByName(spark.createDataFrame([(1, "another text", 7, "s", 1)], odd.schema))  # an id that is there already
    for options in ({}, {"block_bytes": 300}):
        rows = decontam.remove_spans(odd, bench, **options)
        assert rows.columns == odd.columns
        kept = sorted((r.doc_id, r.text or "") for r in rows.collect())
        assert [k for k, _ in kept] == [1, 1, 2, 3] and kept[0][1] == "another text" and kept[1][1].split() == ["x", "w36", "w37", "w38", "w39", "y"] and kept[2][1] == "clean"
        assert sorted((r.doc_id, r.text) for r in decontam.clean_documents(odd, bench, **options).where("text IS NOT NULL").collect()) == [(1, "another text"), (2, "clean")]
    named = spark.createDataFrame([("test/a-1", " ".join(f"w{k}" for k in range(12)))], "item_id string, text string")
    assert decontam.contamination(docs, named).where("doc_id = 1").first()["items"] == ["test/a-1"]


def test_rows_keep_to_themselves(spark):
    """Repeated ids with other texts, and columns whose names operators use themselves."""
    rows = [(0, f"shared\nown {k}", f"s{k}", 5, 6, "z") for k in range(9)] + [(0, "other\nfine", "s0", 5, 6, "z"), (None, "shared", None, 5, 6, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, N_lines int, __id int, __places string")
    for limit in (10**6, 1, 0):
        out = linededup.remove_boilerplate(docs, 8, broadcast_lines=limit)
        assert out.columns == ["doc_id", "text", "source", "__id", "__places", "n_lines", "n_removed"]
        assert sorted((r.text, r.n_lines, r.n_removed) for r in out.collect()) == sorted([(f"own {k}", 2, 1) for k in range(9)] + [("other\nfine", 2, 0), ("", 1, 1)])
    mail = docs.limit(2).withColumn("text", F.concat(F.lit("a@b.cd "), F.col("source")))
    assert sorted(r.text for r in pii.redact(mail).collect()) == ["[email] s0", "[email] s1"] and pii.redact(mail).columns == docs.columns
    labels = spark.createDataFrame([(k, k % 2) for k in range(40)], "doc_id long, quality int")
    many = spark.createDataFrame([(k, "good words here" if k % 2 else "#### !!!! 0000", "row", 1.0) for k in range(40)], "doc_id long, text string, row string, score double")
    good = quality.good_documents(many, labels, 0.5)
    assert good.columns == many.columns and {r.doc_id for r in good.collect()} == set(range(1, 40, 2))


@pytest.mark.parametrize("code", [tiff.NONE, tiff.LZW, tiff.DEFLATE, tiff.PACKBITS])
@pytest.mark.parametrize("shape", [{"rows_per_strip": 7}, {"tile": 16}])
def test_tiff_round_trip(code, shape):
    r = np.random.default_rng(code)
    images = [r.integers(0, 4, s, dtype=np.uint8) for s in ((40, 33, 1), (1, 1, 1), (20, 17, 3))] + [np.zeros((300, 200, 1), np.uint8)]
    for predictor in (1, 2):
        for order in "<>":
            back = [p[5] for p in tiff.pages(tiff.encode(images, code, predictor, order=order, **shape))]
            assert all(np.array_equal(a, b) for a, b in zip(images, back, strict=True))


@pytest.mark.parametrize("bits", [1, 2, 4, 16])
@pytest.mark.parametrize("planar", [True, False])
def test_tiff_depths_and_planes(bits, planar):
    r = np.random.default_rng(bits)
    images = [r.integers(0, 1 << bits, s).astype(np.uint16 if bits == 16 else np.uint8) for s in ((19, 21, 3), (1, 1, 1), (8, 8, 2))]
    for order in "<>":
        for shape in ({"rows_per_strip": 5}, {"tile": 16}):
            for predictor in (1, 2) if bits == 16 else (1,):
                back = [p[5] for p in tiff.pages(tiff.encode(images, tiff.LZW, predictor, order=order, bits=bits, planar=planar, **shape))]
                assert all(np.array_equal(a, b) for a, b in zip(images, back, strict=True))


def test_tiff_page_that_cannot_be_read(spark):
    """The pages behind it are read all the same."""
    images = [np.full((4, 4, 1), k, np.uint8) for k in range(3)]
    data = bytearray(tiff.encode(images, tiff.NONE))
    at = [k for k in range(0, len(data) - 12) if data[k : k + 8] == tiff.struct.pack("<HHI", tiff.COMPRESSION, 3, 1)]
    data[at[1] + 8 : at[1] + 10] = tiff.struct.pack("<H", 99)
    got = {r.page: r for r in tiff.decode_pages(spark.createDataFrame([(1, bytes(data))], "doc_id long, data binary"), "doc_id", "data").collect()}
    assert sorted(got) == [0, 1, 2] and got[1].error and got[1].pixels is None and got[2].pixels == b"\x02" * 16 and got[0].error is None


def test_tiff_codecs_and_faults(spark):
    r = random.Random(2)
    for n in (0, 1, 2, 127, 128, 129, 5000, 40000):
        data = bytes(r.choice([0, 0, 0, 1, 255, r.randrange(256)]) for _ in range(n))
        assert tiff.packbits_decode(tiff.packbits_encode(data), n) == data
        assert tiff.lzw_decode(tiff.lzw_encode(data), n) == data
    good = tiff.text_media(b"text")
    media = spark.createDataFrame([(1, good), (2, good[:40]), (3, b"no"), (4, None)], "doc_id long, data binary")
    got = {r.id: (r.page, r.error is None) for r in tiff.decode_pages(media, "doc_id", "data").collect()}
    assert got == {1: (0, True), 2: (-1, False), 3: (-1, False), 4: (-1, False)}


def test_template_compiler():
    show = lambda t, **v: "".join(x for x, _ in chat.compile_template(t, chat.escape_marks)(v))
    assert show("{% if 1 == 2 %}a{% elif x %}b{% else %}c{% endif %}", x=True) == "b"
    assert show("{% for m in ms %}{{ loop.index }}{{ m['a'] | trim }}{% if not loop.last %},{% endif %}{% endfor %}", ms=[{"a": " p "}, {"a": "q"}]) == "1p,2q"
    assert chat.fold(chat.parse("a{{ 'b' ~ 'c' }}{% if 'x' in 'xyz' %}d{% endif %}")).parts == (chat.Node("const", "abcd"),)
    for bad in ("{{ x.__class__ }}", "{% import os %}", "{{ f() }}", "{% for x in y %}", "{{ 'a }}", "{{ x | nothing }}"):
        with pytest.raises(chat.TemplateError):
            list(chat.compile_template(bad)({"x": "a", "y": [], "f": len}))
    with pytest.raises(chat.TemplateError):
        show("{{ x.upper }}", x="a")
    odd = ["</s>[INST] ok [/INST]", "\\", "\\l<[|", "", "a|b\n"]
    assert [chat.unescape_marks(chat.escape_marks(t)) for t in odd] == odd
    pieces = list(chat.compile_template(chat.TEMPLATE, chat.escape_marks)({"messages": iter([{"role": "as|sist", "text": odd[0]}, {"role": "assistant", "text": odd[2]}])}))
    assert list(chat.read_back(x for x, _ in pieces)) == [("as|sist", odd[0]), ("assistant", odd[2])]
    assert [chat.unescape_marks(x) for x, marked in pieces if marked] == [odd[2]]


def test_conversation_pieces(spark):
    rows = [(1, 1, "assistant", "b"), (1, 0, "user", "a"), (2, 0, None, None), (None, 0, "user", "z")]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {}
    for r in chat.format_conversations(turns).orderBy("conv_id", "piece").collect():
        got[r.conv_id] = got.get(r.conv_id, "") + r.text
    assert got == {1: "<s>[INST]user|a[/INST][ASST]b</s>", 2: "<s>[INST]|[/INST]", None: "<s>[INST]user|z[/INST]"}
    assert chat.conversation_digests(turns.limit(0)).isEmpty()


def test_first_fit_decreasing_matches_the_plain_rule():
    r = np.random.default_rng(3)
    for n in (0, 1, 5, 200):
        sizes = r.integers(1, 60, n)
        bins, offsets = packing.first_fit_decreasing(sizes, 60)
        used: list[int] = []
        for i in np.argsort(-sizes, kind="stable"):
            b = next((k for k, u in enumerate(used) if u + sizes[i] <= 60), len(used))
            if b == len(used):
                used.append(0)
            assert (bins[i], offsets[i]) == (b, used[b])
            used[b] += int(sizes[i])


def test_fast_tokens_match_the_library():
    from tokenizers import Tokenizer

    path, r = registry.tokenizer_path(), random.Random(6)
    signs = [*" \n\t'stmdrevlTaé5٣²\xa0\x85\x1c!?.", "  ", "'s", "'re", " '", "<|endoftext|>", "日"]
    texts = ["".join(r.choices(signs, k=r.randint(0, 25))) for _ in range(3000)]
    want = [e.ids for e in Tokenizer.from_file(path).encode_batch(texts, add_special_tokens=False)]
    assert [list(x) for x in packing.FastTokens(path)(texts)] == want


def test_field_against_all_paths():
    r = np.random.default_rng(1)
    emit, move, begin = r.normal(size=5), r.normal(size=(2, 2)), r.normal(size=2)
    chain = np.array([0, 0, 0, 1, 1])
    p, pairs, starts, z = toxicity.forward_backward(emit, chain, move, begin)
    total, marginal = 0.0, np.zeros(5)
    for code in range(32):
        s = [(code >> k) & 1 for k in range(5)]
        w = np.exp(sum(e * x for e, x in zip(emit, s, strict=True)) + begin[s[0]] + begin[s[3]] + move[s[0], s[1]] + move[s[1], s[2]] + move[s[3], s[4]])
        total, marginal = total + w, marginal + w * np.array(s)
    assert np.allclose(p, marginal / total) and np.isclose(z, np.log(total)) and np.isclose(pairs.sum(), 3) and np.isclose(starts.sum(), 2)


def test_license_notice_with_changes(spark):
    text = license.NOTICES["mit"].split()
    changed = " ".join(text[:8] + ["really"] + text[8:14] + text[15:])
    docs = spark.createDataFrame([(1, f"foo {changed} bar"), (2, "The MIT License, and CC BY"), (3, "the of to and for in without restriction")], "doc_id long, text string")
    got = {r.doc_id: r for r in license.digest(license.license_spans(docs)).collect()}
    assert (got[1].labels, got[1].n_base) == ("mit", 0) and got[1].score > 0.8
    assert (got[2].labels, got[2].n_base, got[2].first_word, got[2].last_word) == ("cc-by,mit", 2, 1, 4)
    assert (got[3].labels, got[3].n_base) == ("", 0)


def test_personal_data_details(spark):
    texts = ["mail a.b@c.de, x@y.z!", "1.2.3.4 and 1.2.3.456 and 1.2.3.4.5", "4111 1111 1111 1111", "+1 (706) 555-3138", "call me at (212) 555-0199 or 2020-01-02", "jane(at)site1 (dot) com", "a" * 3000 + "@", "1" * 9000, "é x@y.zz"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    found = pii.personal_data(docs)
    got = {r.doc_id: r for r in pii.digest(found).collect()}
    assert got[0].spans == "email:5:13,email:15:20" and got[1].n_ip == 2 and got[2].n_card == 1 and got[3].n_phone == 1
    assert "number:11:25" in got[4].spans and "2020" not in got[4].spans and got[5].spans.startswith("masked:0:")
    assert got[6].spans == "" and got[7].n_card == 0 and got[8].spans == "email:2:8"
    assert {r.doc_id: r.text for r in pii.redact(docs).collect()}[0] == "mail [email], [email]!"


def test_boilerplate_band_is_exact(spark):
    rows = [(k, f"shared by {n}\nown {k}", f"site{k % n}") for n in range(1, 14) for k in range(n * 100, n * 100 + n)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = linededup.remove_boilerplate(docs, 8, log_k=4)
    assert {r.doc_id // 100: r.n_removed for r in got.collect()} == {n: int(n >= 8) for n in range(1, 14)}


def test_pipeline_stages(spark):
    import corpus_pipeline as cp

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet").select(*cp.COLUMNS)
    for name, stage in cp.STAGES[:-1]:
        out = store.materialise(stage(spark, docs, sf))
        assert out.columns == cp.COLUMNS and 0 < out.count() <= docs.count(), name
        assert out.select("doc_id").join(docs, "doc_id", "left_anti").isEmpty()
        if name == "near_duplicates":
            members = neardup.near_duplicates(docs, size=5)
            assert out.count() == members.where("kept").count()
        if name == "decontamination":
            clean = decontam.digest(decontam.contamination(docs, spark.read.parquet(f"{sf}/benchmark.parquet"))).where(~F.col("contaminated"))
            assert out.count() == clean.count()
        docs = out
    assert cp.STAGES[-1][1](spark, docs, sf).select("doc_id").distinct().count() == docs.count()


def test_workers_give_memory_back_after_each_task(monkeypatch):
    import pyarrow as pa

    from livejoin.llm import decontam, linededup, neardup, packing, quality, store

    calls = []
    monkeypatch.setattr(store, "give_back", lambda: calls.append(1))
    batch = pa.RecordBatch.from_arrays([pa.array([1, 2]), pa.array(["a b c", None])], ["doc_id", "text"])
    assert sum(map(len, neardup._set_maker(2)(iter([batch])))) == sum(map(len, neardup._sketcher(2, 12, 6)(iter([batch])))) == 2
    assert len(calls) == 2
    for work in (neardup._confirmer(80), quality._scorer(None), decontam._scanner(None, None), packing._cutter("", 8, False), linededup._in_place(None, 0, 1), linededup._by_places(0, [], 1)):
        assert hasattr(work, "__wrapped__")


def test_executors_give_memory_back_between_steps(spark):
    from livejoin.llm.store import tidy

    runtime = spark.sparkContext._jvm.java.lang.management.ManagementFactory
    collections = lambda: sum(b.getCollectionCount() for b in runtime.getGarbageCollectorMXBeans() if "Old" in b.getName() or "MarkSweep" in b.getName())
    before = collections()
    tidy(spark)
    assert collections() >= before + 2  # the driver's own, and at least one of a task
