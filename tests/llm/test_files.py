import hashlib
import random
import zlib
from pathlib import Path

import numpy as np
from patmine import _tokenizer_assets
import pytest
from pyarrow import fs
from tokenizers import Tokenizer

from patmine.llm import entry, sstable, warc_zstd

SF = "/root/testdata/sf0.001"
TOKENIZER = _tokenizer_assets.path("word_bpe_49k.json")


def plain_ids(texts):
    tool = Tokenizer.from_file(TOKENIZER)
    return [tool.encode(t or "", add_special_tokens=False).ids + [2] for t in texts]


def test_token_query_against_plain_encoding(spark):
    rows = spark.read.parquet(f"{SF}/documents.parquet").orderBy("doc_id").collect()
    got = {r["doc_id"]: r for r in entry.op4_token_tables(spark, SF).collect()}
    at = 0
    for r, ids in zip(rows, plain_ids([r["text"] for r in rows]), strict=True):
        g = got[r["doc_id"]]
        assert (g["start"], g["n_tokens"], g["ids_crc32"]) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)


def test_pieces_equal_whole_texts():
    odd = ["It's  here 'll x", "a\x1cb c\x1f d", "<|endoftext|> x<|startoftext|>y", "é ́e", "日本語 テキスト 123", "ΣΑΣ İstanbul ß", "", " \n", "don't 'S 's", "abc. (Def), é! x-y ÀB... --q== \"ok\" it's. o'Clock, #tag $5 a&b;", "x" * 3000, "\U0001f600‍\U0001f600 ok"]
    draw = random.Random(7)
    for signs in ("aB'sTdlLvVeErm 1_.,<|é", [chr(i) for i in range(1, 256)], "ß\xaa\xb5\xd7 \u0130Σσ'aa\u0301²Ⅷ "):
        odd += ["".join(draw.choice(signs) for _ in range(draw.randrange(30))) for _ in range(400)]
    encoder = sstable.PieceEncoder(Path(TOKENIZER).read_bytes(), 2)
    assert encoder.parted
    assert [list(np.frombuffer(v, encoder.kind)) for v in map(encoder.encode, odd)] == plain_ids(odd)


def test_other_tokenizers_encode_whole_texts(spark, odd_docs):
    others = [p for p in sorted(Path(TOKENIZER).parent.glob("*.json")) if p.name != Path(TOKENIZER).name]
    tried = 0
    for path in others:
        try:
            tool = Tokenizer.from_file(str(path))
        except Exception:  # not a tokenizer's file
            continue
        tried += 1
        encoder = sstable.PieceEncoder(path.read_bytes(), 2)
        texts = ["It's  here 'll x", "a\x1cb  c", "日本語 123", "", "tabs\tand\nlines  two"]
        if not encoder.parted:
            assert [list(np.frombuffer(v, encoder.kind)) for v in map(encoder.encode, texts)] == [tool.encode(t, add_special_tokens=False).ids + [2] for t in texts]
            got = {r["doc_id"]: r["n_tokens"] for r in sstable.table_round_trip(odd_docs.where("doc_id > 4"), str(path)).collect()}
            assert got == {r["doc_id"]: len(tool.encode(r["text"] or "", add_special_tokens=False).ids) + 1 for r in odd_docs.where("doc_id > 4").collect()}
            break
    assert tried


def test_long_pieces_are_not_remembered():
    encoder = sstable.PieceEncoder(Path(TOKENIZER).read_bytes(), 2)
    for i in range(5):
        encoder.encode(f"x{'y' * 200}{i} plain \x1c{'z' * 300}")
    assert all(len(p) <= sstable.LONG_PIECE for p in [*encoder.parts, *encoder.runs])


def test_odd_documents_round_trip_in_order(spark, odd_docs):
    got = sstable.table_round_trip(odd_docs, TOKENIZER, file_bytes=64).orderBy("start").collect()
    assert len(got) == odd_docs.count()
    assert got[0]["doc_id"] is None and [r["doc_id"] for r in got[1:]] == sorted(r["doc_id"] for r in got[1:])
    at = 0
    for r in got:
        assert r["start"] == at
        at += r["n_tokens"]
    rows = odd_docs.collect()
    want = [(r["doc_id"], zlib.crc32(np.array(i, "<u4").tobytes())) for r, i in zip(rows, plain_ids([r["text"] for r in rows]), strict=True)]
    assert sorted(map(str, want)) == sorted(str((r["doc_id"], r["ids_crc32"])) for r in got)
    assert sstable.table_round_trip(odd_docs.limit(0), TOKENIZER).count() == 0


def test_lookup_in_a_file(tmp_path):
    draw = random.Random(1)
    ids = sorted(draw.sample(range(-(10**6), 10**12), 3000))
    table = sstable.TableWriter(2)
    values = {i: np.arange(draw.randrange(60), dtype="<u2") + draw.randrange(9) for i in ids}
    for i in ids:
        table.add(sstable.key_of(i), values[i].tobytes())
    path = tmp_path / "t.sst"
    path.write_bytes(b"".join(table.close()))
    disk = fs.LocalFileSystem()
    for i in draw.sample(ids, 200):
        assert list(sstable.lookup(disk, str(path), i)) == list(values[i])
        assert i + 1 in values or sstable.lookup(disk, str(path), i + 1) is None
    assert sstable.lookup(disk, str(path), None) is None and sstable.lookup(disk, str(path), 10**15) is None
    reader = sstable.TableReader.of(path.read_bytes())
    assert [i for i, _ in reader.scan()] == ids and len(reader.places) > 5
    assert sum(reader.may_hold(-(10**9) - i) for i in range(2000)) < 60
    broken = bytearray(path.read_bytes())
    broken[10] ^= 1
    with pytest.raises(ValueError, match="checksum"):
        list(sstable.TableReader.of(bytes(broken)).scan())


def brute_warc(rows):
    groups = {}
    for page, html in rows:
        data = (html or "").encode()
        if len(data) >= 1000:
            groups.setdefault(data, []).append(page)
    out = []
    for page, html in rows:
        data = (html or "").encode()
        best = max((x for x in groups.get(data, []) if x is not None), default=None)
        kind = "revisit" if len(data) >= 1000 and page != best else "response"
        out.append((page, len(data), hashlib.sha1(data).hexdigest(), kind, best if kind == "revisit" else None))
    return out


def test_archive_query(spark):
    rows = [(r["page_id"], r["html"]) for r in spark.read.parquet(f"{SF}/pages.parquet").collect()]
    assert sorted(map(tuple, entry.op10_warc_dictionary(spark, SF).collect())) == sorted(brute_warc(rows))


def test_odd_pages_and_repeated_rows(spark):
    big, wide = "<p>" + "x" * 1200, "é" * 600
    rows = [(1, big), (2, big), (7, big), (3, "small"), (4, "small"), (5, None), (6, ""), (8, wide), (9, wide), (-4, "y" * 999), (-5, "y" * 999), (None, big)]
    pages = spark.createDataFrame([(p, "http://x/\r\ny" if p == 1 else None, h, "x") for p, h in rows], "page_id long, url string, html string, digest string")
    got = sorted(map(str, map(tuple, warc_zstd.archive_round_trip(pages).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to").collect())))
    assert got == sorted(map(str, brute_warc(rows)))
    twice = spark.createDataFrame([(1, "u", big), (1, "u", big)], "page_id long, url string, html string")
    assert sorted((r["record_type"], r["refers_to"]) for r in warc_zstd.archive_round_trip(twice).collect()) == [("response", None), ("revisit", 1)]
    assert warc_zstd.archive_round_trip(pages.limit(0)).count() == 0


def test_archive_layout(spark, tmp_path):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    manifest = warc_zstd.write_archives(pages, f"file://{tmp_path}/w").collect()
    files = sorted(Path(tmp_path, "w").glob("*.warc.zst"))
    assert len(files) == len(manifest) and sum(m["records"] for m in manifest) == pages.count()
    data = files[0].read_bytes()
    assert data[:4] == b"\x5d\x2a\x4d\x18"
    htmls = {r["page_id"]: r["html"] for r in pages.collect()}
    found = [r for f in files for r in warc_zstd.read_archive(f.read_bytes())]
    assert {r["page_id"]: r["payload"].decode() for r in found if r["payload"] is not None}.items() <= htmls.items()
    raw = sum(len(h.encode()) for h in htmls.values())
    assert sum(f.stat().st_size for f in files) < raw


def test_reading_many_small_records_is_linear(tmp_path):
    import time

    import zstandard

    def seconds(n):
        lead = b"<p>some text that repeats</p>" * 20
        tool = zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(lead))
        one = [tool.compress(warc_zstd.encode_record(i, None, b"<p>%d</p>" % i, hashlib.sha1(b"<p>%d</p>" % i).hexdigest(), None, False)) for i in range(n)]
        data = warc_zstd.dictionary_frame(lead) + b"".join(one)
        began = time.perf_counter()
        assert [r["page_id"] for r in warc_zstd.read_archive(data)] == list(range(n))
        return time.perf_counter() - began

    seconds(100)
    assert seconds(40_000) < 12 * seconds(5_000) + 0.5
    with pytest.raises(ValueError, match="ends inside"):
        data = warc_zstd.dictionary_frame(b"abc") + zstandard.ZstdCompressor(dict_data=zstandard.ZstdCompressionDict(b"abc")).compress(b"x" * 9999)[:-3]
        list(warc_zstd.read_archive(data))
