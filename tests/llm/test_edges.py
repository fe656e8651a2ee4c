"""Nulls, empty and very long texts, ties, repeated rows, empty tables and clashing extra columns, for every operator and stage."""

import hashlib
import random

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from leanarchive.llm import exact_dedup, language_id, line_templates, mixing, near_dedup, packing, secrets, suffix_dedup, topk, toxicity

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, kept string, size string, bucket string, norm_text string, score string, KEEP_ID string"
WORDS = [f"w{i % 977}x{i % 13}" for i in range(60_000)]


def row(i, text, lang="en", source="a"):
    return (i, text, lang, source, len(text or ""), "x", "y", "z", "n", "s", "k")


@pytest.fixture(scope="module")
def odd(spark):
    long_text = " ".join(WORDS)
    same = "one two three four five six seven eight nine ten"
    rows = [
        row(1, None), row(2, ""), row(3, " \t\n"), row(4, same), row(5, same), row(5, same), row(6, "short text"), row(7, "1234 5678 !!"),
        row(8, long_text, "de", "b"), row(9, long_text, None, None), row(None, same, "en", "b"), row(None, None, None, None), row(10, "héllo wörld ñandú " * 40, "es", "c"),
        (11, None, None, None, None, None, None, None, None, None, None),
    ]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(4, 1, 0), (5, 0, 1), (None, 1, 1), (6, None, None), (5, 0, 1)], "doc_id long, quality int, toxic int")


def test_exact(odd, empty):
    got = {}
    for r in exact_dedup.exact_groups(odd, keep="largest").select("doc_id", "_keep_id", "group_size", "_kept", "text_sha256").collect():
        got.setdefault(r["doc_id"], []).append(r)
    assert {r["_keep_id"] for r in got[4] + got[5] + got[None][:0]} == {5}
    assert got[4][0]["group_size"] == 4 and sum(r["_kept"] for r in got[4] + got[5]) == 1
    assert got[1][0]["text_sha256"] == hashlib.sha256(b"").hexdigest() == got[2][0]["text_sha256"]
    assert got[1][0]["group_size"] == 4 and got[11][0]["_kept"] and not got[8][0]["_kept"]
    kept = exact_dedup.drop_copies(odd, keep="smallest")
    assert kept.columns == odd.columns and kept.count() == 7
    assert exact_dedup.exact_groups(empty).count() == 0


def test_exact_hot_text(spark):
    docs = spark.createDataFrame([(i, "hot" if i % 2 else f"t{i}") for i in range(400)] + [(399, "hot"), (None, "hot")], "doc_id long, text string")
    for keep, best in (("largest", 399), ("smallest", 1)):
        rows = exact_dedup.exact_groups(docs, keep=keep).collect()
        assert len(rows) == 402 and {r["keep_id"] for r in rows if r["text"] == "hot"} == {best} and {r["group_size"] for r in rows if r["text"] == "hot"} == {202}
        assert sum(r["kept"] for r in rows) == 201


def test_exact_hot_repeats(spark):
    """Of hot texts whose rows repeat one identifier, or have none, exactly one row stays, also after a shuffle; columns with clashing names survive."""
    rows = [(7, "hot", "x" if i % 3 else "y", i % 2) for i in range(60)] + [(None, "cool", "x", 1)] * 50 + [(None, None, None, None)] * 40 + [(i, f"t{i}", "z", 0) for i in range(30)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, best string, copies int").repartition(5)
    for keep in ("largest", "smallest"):
        got = exact_dedup.exact_groups(docs, keep=keep).collect()
        assert len(got) == 180 and sum(r["kept"] for r in got) == 33
        assert sorted(r["text"] or "" for r in got if r["kept"] and r["text"] in ("hot", "cool", None)) == ["", "cool", "hot"]
        assert sorted((r["best"] or "", r["copies"] or 0) for r in got if r["text"] == "hot") == sorted((r[2], r[3]) for r in rows[:60])
        assert {(r["keep_id"], r["group_size"]) for r in got if r["text"] == "hot"} == {(7, 60)}


def test_near(odd, empty):
    rows = near_dedup.near_groups(odd, 85).collect()
    assert len(rows) == 14
    by = {r["doc_id"]: r for r in rows if r["doc_id"] is not None}
    assert by[5]["component_id"] == 4 and not by[5]["kept"] and by[4]["n_shingles"] == 6
    assert by[9]["component_id"] == 8 and all(by[i]["n_shingles"] == 0 and by[i]["component_id"] == i for i in (1, 2, 3, 11))
    assert by[6]["n_shingles"] == 1
    assert all(r["component_id"] is None and r["kept"] for r in rows if r["doc_id"] is None)
    assert near_dedup.near_groups(empty, 85).count() == 0
    kept = near_dedup.drop_near_copies(odd, 80)
    assert kept.columns == odd.columns and sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 0, 1, 2, 3, 4, 6, 7, 8, 10, 11]


def test_mix(odd, empty):
    rows = mixing.mix(odd).collect()
    assert len(rows) == 14 and all(0 <= r["taken"] <= 2 * r["size"] for r in rows)
    total = sum(r["size"] for r in rows)
    assert abs(sum({r["source"]: r["target"] for r in rows}.values()) - 1.5 * total) < 1e-6 and sum(r["taken"] for r in rows) == int(1.5 * total)
    for s in {r["source"] for r in rows}:
        own = [r for r in rows if r["source"] == s]
        assert abs(sum(r["taken"] for r in own) - own[0]["target"]) <= mixing.PACKET
    assert mixing.mix(empty).count() == 0 and mixing.mixed_documents(empty).count() == 0 and mixing.mixed_order(empty).count() == 0
    order = mixing.mixed_order(odd).collect()
    assert sum(r["words"] for r in order) == sum(r["taken"] for r in rows)
    assert [r["virtual_finish"] for r in order] == sorted(r["virtual_finish"] for r in order)
    assert mixing.mixed_documents(odd).columns == odd.columns


def sorted_mix(rows, packet, copies=2):
    """(place in the mix, copy, words given) of each row of mix(), by sorting all packets in one list and cutting it."""
    numbers = {s: k for k, s in enumerate(sorted({r["source"] for r in rows}, key=lambda s: (s is None, s)))}
    parts = []
    for i, r in enumerate(rows):
        for c in range(copies):
            for p in range(0, r["size"], packet):
                n = min(packet, r["size"] - p)
                parts.append(((r["start"] + c * r["source_size"] + p + n) / r["target"], numbers[r["source"]], r["start"], c, p, n, i))
    left, taken = int(1.5 * sum(r["size"] for r in rows)), []
    for *_, c, _p, n, i in sorted(parts):
        if min(n, left) > 0:
            taken.append((i, c, min(n, left)))
        left -= min(n, left)
    return taken


@pytest.mark.parametrize("packet", [1, 5, 256])
def test_mix_is_the_sorted_cut(spark, packet, monkeypatch):
    """taken is what a cut at the budget leaves of all packets sorted by virtual time; slots of any width agree."""
    monkeypatch.setattr(mixing, "SLOT_WORDS", 40)
    docs = spark.createDataFrame([row(i, "w " * (1 + i * 7 % 23), None, "abc"[i * i % 3]) for i in range(90)], SCHEMA)
    rows = mixing.mix(docs, packet=packet).collect()
    want = {}
    for i, _, n in sorted_mix(rows, packet):
        want[i] = want.get(i, 0) + n
    assert [r["taken"] for r in rows] == [want.get(i, 0) for i in range(90)]
    if packet < 256:
        for s in "abc":
            own = [r for r in rows if r["source"] == s]
            assert not own or abs(sum(r["taken"] for r in own) - own[0]["target"]) <= packet


def test_mixed_documents_without_identifiers(spark):
    """Rows with null and repeated identifiers keep their own places: the mix has the copies that the sorted cut gives, text by text."""
    rows = [row(None if i % 3 else i % 5, f"{'w ' * (i + 1)}", None, "ab"[i % 2]) for i in range(60)]
    docs = spark.createDataFrame(rows, SCHEMA)
    placed = mixing.mix(docs, packet=8).collect()
    want = {}
    for i, c, _ in sorted_mix(placed, 8):
        want.setdefault(placed[i]["size"], set()).add(c)
    got = {}
    for r in mixing.mixed_documents(docs, packet=8).collect():
        got[len(r["text"].split())] = got.get(len(r["text"].split()), 0) + 1
    assert len(placed) == 60 and got == {k: len(c) for k, c in want.items()}


def test_packing(odd, empty):
    rows = packing.pack(odd, capacity=512, per_source=2).collect()
    bins = {}
    for r in rows:
        bins.setdefault(r["bin_id"], []).append(r)
    for b in bins.values():
        b.sort(key=lambda r: r["bin_offset"])
        assert b[-1]["bin_offset"] + b[-1]["n_words"] == b[0]["bin_words"] <= 512
        assert len({r["doc_id"] for r in b if r["doc_id"] in (4, 5)}) <= 1
    assert sum(r["n_words"] for r in rows if r["doc_id"] == 8) == 60_000
    assert packing.pack(empty).count() == 0


def test_language(odd, empty):
    model = language_id.fit(odd)
    out = {(r["doc_id"], r["text"]): r for r in language_id.identify(odd, model).collect()}
    assert all(out[k]["lang_pred"] == "und" and out[k]["_score"] == 0 for k in ((1, None), (2, ""), (3, " \t\n"), (7, "1234 5678 !!")))
    assert all(0 <= r["_score"] <= 1 for r in out.values())
    assert language_id.fit(empty) is None and language_id.identify(empty, None).count() == 0
    assert {r["lang_pred"] for r in language_id.identify(odd, None).collect()} == {"und"}
    kept = language_id.drop_unreadable(odd, model)
    assert kept.columns == odd.columns and kept.where("doc_id in (1, 2, 3, 7, 11)").count() == 0


def test_language_rejects(spark):
    """Lettered gibberish and texts of an unlearned language go, clean texts stay, however many languages are learned."""
    rng = random.Random(5)

    def words(sounds, n):
        return " ".join("".join(rng.choice(sounds) for _ in range(rng.randint(1, 3))) for _ in range(n))

    tongues = {"aa": ["ber", "ung", "sch", "ein"], "bb": ["cion", "que", "los", "ado"], "cc": ["eau", "oir", "ment", "elle"]}
    for n in (1, 2, 3):
        learned = list(tongues)[:n]
        rows = [row(i, words(tongues[k], 6 + i % 50), k) for j, k in enumerate(learned) for i in range(200 * j, 200 * j + 200)]
        clean = [row(10_000 + i, words(tongues[k], 3 + i), None) for k in learned for i in range(40)]
        strange = [row(20_000 + i, words(["th", "ow", "ly", "nk", "ri"], 5 + i), None) for i in range(40)] + [row(30_000 + i, words("bcdfghjklmnpqrstvwxz", 12 + i), None) for i in range(40)] + [row(40_000, "Все люди рождаются свободными", None)]
        model = language_id.fit(spark.createDataFrame(rows, SCHEMA))
        kept = language_id.drop_unreadable(spark.createDataFrame(clean + strange, SCHEMA), model).collect()
        assert sorted(r["doc_id"] for r in kept) == sorted(r[0] for r in clean), n


def test_language_of_many(spark):
    """Every label is learned, the rarest too; the sample stays bounded."""
    signs = [chr(97 + k // 26) + chr(97 + k % 26) + "q" for k in range(70)]
    rows = [row(100 * k + i, " ".join([s] * (3 + i)), s) for k, s in enumerate(signs) for i in range(12 if k else 6)]
    model = language_id.fit(spark.createDataFrame(rows, SCHEMA), per_language=5)
    assert model.languages == sorted(signs)
    new = spark.createDataFrame([row(k, " ".join([s] * 20), None) for k, s in enumerate(signs)], SCHEMA)
    assert {r["doc_id"]: r["lang_pred"] for r in language_id.identify(new, model).collect()} == dict(enumerate(signs))


def test_suffix(odd, empty):
    by = {}
    for r in suffix_dedup.remove_repeats(odd).collect():
        by.setdefault(r["doc_id"], []).append(r)
    assert sum(map(len, by.values())) == 14
    assert by[9][0]["n_removed"] == by[9][0]["n_bytes"] and by[9][0]["n_spans"] == 1
    assert by[1][0]["n_bytes"] == 0 and by[1][0]["kept_sha256"] == hashlib.sha256(b"").hexdigest()
    assert by[10][0]["n_removed"] > 0 and by[4][0]["n_removed"] == 0
    assert suffix_dedup.remove_repeats(empty).count() == 0


def test_toxicity(odd, empty, labels):
    scorer = toxicity.fit(odd, labels)
    rows = toxicity.score(odd, scorer).collect()
    assert len(rows) == 14 and all(0 <= r["score"] <= 1 for r in rows)
    assert toxicity.score(empty, toxicity.fit(empty, labels.limit(0))).count() == 0
    seed = toxicity.train([], [])
    assert toxicity.score(odd.select("doc_id", F.lit("you idiot").alias("text")), seed).first()["score"] > 0.7


def test_secrets(odd, empty):
    rows = secrets.find_secrets(odd).collect()
    assert len(rows) == 14 and all(r["spans"] == [] for r in rows)
    assert secrets.find_secrets(empty).count() == 0


def test_lines(odd, empty):
    rows = line_templates.drop_recurring(odd, min_docs=2).collect()
    by = {}
    for r in rows:
        by.setdefault(r["doc_id"], []).append(r)
    assert len(rows) == 14 and by[4][0]["n_dropped"] == 1 and by[4][0]["kept_text"] == ""
    assert by[1][0]["n_lines"] == 0 and by[3][0]["n_dropped"] == 0 and by[6][0]["kept_text"] == "short text"
    assert line_templates.drop_recurring(empty).count() == 0


def test_topk(spark):
    v = [1.0, 0.5]
    rows = [(0, v, "a"), (1, v, "b"), (2, v, "c"), (2, [1.0, 0.25], "c"), (3, None, "d"), (4, [float("nan"), 1.0], "e"), (5, [1.0, None], "f"), (None, v, "g"), (6, [1.0], "h"), (20, [], "i"), (40, [1.0], "j")]
    got = topk.top_k(spark.createDataFrame(rows, "vec_id long, embedding array<float>, rank string"), k=3).collect()
    by = {}
    for r in sorted(got, key=lambda r: r["rank"]):
        by.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    assert by == {0: [(1, 64 * 64 + 32 * 32), (2, 64 * 64 + 32 * 32), (2, 64 * 64 + 32 * 16)], 40: [(6, 64 * 64)]}
    assert topk.top_k(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_pipeline(spark, odd, empty, tmp_path):
    for docs, n in ((odd, True), (empty, False)):
        for name, stage in corpus_pipeline.STAGES:
            docs_next = stage(spark, docs, "")
            if name != "packing":
                assert docs_next.columns == odd.columns
            path = str(tmp_path / f"{name}-{n}")
            docs_next.write.parquet(path)
            docs = spark.read.parquet(path)
        assert (docs.count() > 0) == n
