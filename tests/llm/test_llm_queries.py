"""Every registered corpus query against its SQL, a library or brute force, on the smallest tables."""

import hashlib
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest

from rulestep.llm import entries, language_id, line_dedup, media
from tests.llm.test_suffix_dedup import by_hand

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def texts(spark):
    return {r.doc_id: r.text for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()}


def rows(spark, name):
    return [r.asDict() for r in entries.queries()[name](spark, SF).collect()]


@pytest.mark.parametrize("name", sorted(entries.oracle_sql()))
def test_equals_its_sql(spark, name):
    con = duckdb.connect()
    for t in ("documents", "pages", "benchmark"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    want = con.execute(entries.oracle_sql()[name])
    names = [d[0] for d in want.description]
    got = rows(spark, name)
    assert got and sorted(got[0]) == sorted(names)
    assert sorted(tuple(str(r[c]) for c in names) for r in got) == sorted(tuple(map(str, r)) for r in want.fetchall())


def test_language(spark, texts):
    lang = {r.doc_id: r.lang for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    got = rows(spark, "op1_language_id")
    assert sorted(r["doc_id"] for r in got) == sorted(texts)
    for r in got:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) and 0 <= r["score"] <= 1
        assert (r["lang_pred"] == "und") == (not any(map(str.isalpha, texts[r["doc_id"]] or "")))
    judged = [r for r in got if r["held_out"] and lang[r["doc_id"]] and r["lang_pred"] != "und"]
    assert np.mean([r["lang_pred"] == lang[r["doc_id"]] for r in judged]) > 0.97
    docs = spark.read.parquet(f"{SF}/documents.parquet").selectExpr("doc_id", "text", "concat(lang, doc_id) AS lang")
    with pytest.raises(ValueError):  # languages are not left out in silence
        language_id.fit(docs.union(docs.selectExpr("doc_id", "text", "concat(lang, 'x')")))


def test_coding(spark, texts):
    from rulestep import _tokenizer_assets
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    for r in rows(spark, "op5_bpe"):
        ids = lib.encode(texts[r["doc_id"]] or "", add_special_tokens=False).ids
        assert r["n_tokens"] == len(ids) and r["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(lib.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_media(spark, texts):
    for r in rows(spark, "op6_media"):
        raw = (texts[r["doc_id"]] or "").encode()
        payload = raw + bytes(64 * max(1, -(-len(raw) // 64)) - len(raw))
        stored = media.to_wave(payload)
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"]) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest())
        assert (r["tail_crc32"], r["media_bytes"], r["media_sha256"]) == (zlib.crc32(payload[-64:]), len(stored), hashlib.sha256(stored).hexdigest())
        m = media.mulaw_table()[np.frombuffer(payload, np.uint8)].astype(int)
        assert r["feature"].startswith(f"mulaw:{int((m * m).sum()) // len(m)}:{abs(m).max()}:{int(((m[1:] < 0) != (m[:-1] < 0)).sum())};")


def test_repeated_passages(spark, texts):
    """Documents equal to an earlier one lose all their words; what a document loses, an earlier place holds."""
    got = {r["doc_id"]: r for r in rows(spark, "op7_substring_dedup")}
    seen: dict = {}
    for i in sorted(texts):
        key = " ".join((texts[i] or "").lower().split())
        if key and "\n\n" not in texts[i] and key in seen:
            assert got[i]["n_words"] == len(key.split())
        seen.setdefault(key, i)
    words = lambda t: " " + " ".join((t or "").lower().split()) + " "
    for i, r in got.items():
        data = texts[i].encode()
        for span in r["spans"].split(","):
            a, b = map(int, span.split(":"))
            # runs of 32 words, or whole units: any 32 words of a removed run, or all of a shorter one, stand somewhere earlier
            gone = data[a:b].decode().lower().split()
            part = words(" ".join(gone[:32]))
            assert any(part in words(t) for j, t in texts.items() if j < i) or words(texts[i]).count(part) > 1


def test_repeated_bytes(spark, texts):
    got = sorted((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in rows(spark, "op8_suffix_array_dedup"))
    assert got == [(d, n, k, s, hashlib.sha256(b).hexdigest()) for d, n, k, s, b in by_hand(sorted(texts.items()))]


def test_lines_by_shards_keep_clashing_columns(spark):
    line = "a line that three documents share"
    docs = spark.createDataFrame([(k, f"{line}\nown {k}", 1, 2, 3) for k in range(5)], "doc_id long, text string, doc int, _gone int, _rid int")
    for array_bytes in (line_dedup.ARRAY_BYTES, 0):
        got = {r.doc_id: r for r in line_dedup.dedup_lines(docs, array_bytes=array_bytes).collect()}
        assert [got[k].n_dropped for k in range(5)] == [1, 1, 1, 1, 0] and all((r.doc, r._gone, r._rid) == (1, 2, 3) for r in got.values())


def test_keys_with_equal_first_halves_are_all_held(spark):
    rows_ = [(5, 1, 3, 9), (5, 2, 4, 8), (5, 3, 5, 7), (6, 1, 3, 6), (-1, -1, 3, 5)]
    (row,) = [r.asDict() for r in line_dedup.build_shards(spark.createDataFrame(rows_, "hi long, lo long, n long, last long"), 1).collect()]
    shard = line_dedup.Shard(row)
    hi, lo = (np.array([r[k] for r in rows_] + [5, 7], np.int64).view(np.uint64) if k == 0 else np.array([r[k] for r in rows_] + [9, 77], np.int64).view(np.uint64) for k in (0, 1))
    held, last = shard.probe(hi, lo)
    assert held.tolist() == [True] * 5 + [False] * 2 and last.tolist() == [9, 8, 7, 6, 5, 0, 0]


def test_perfect_hash_is_minimal_and_small():
    keys = np.unique(np.random.default_rng(1).integers(0, 2**64, 50_000, dtype=np.uint64))
    built = line_dedup.PerfectHash.build(keys)
    back = line_dedup.PerfectHash.unpack(*built.pack())
    assert sorted(back.index(keys).tolist()) == list(range(len(keys)))
    assert sum(w.nbytes + b.nbytes for _, w, b in back.levels) < len(keys)
    assert pa.array(back.index(keys)).null_count == 0
