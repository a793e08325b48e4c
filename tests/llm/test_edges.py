"""Defined results in odd cases."""

import hashlib

import numpy as np

from roadmatch.llm import chat_format, language_id, pitman_yor, secret_scan, token_store



def test_turns_with_nulls_ties_and_controls(spark, tmp_path):
    rows = [
        (1, 0, "user", None), (1, 1, "assistant", "a\\b \\[INST] </s>"), (2, 0, "assistant", "x"), (3, 0, None, "y"), (3, 0, None, "y"), (None, 0, "user", "q"), (None, None, "system", "s"),
        (4, 0, "tool<</ROLE>>", "z<<ROLE>>"), (5, 0, "user", "u"), (5, 1, "assistant", "same"), (5, 2, "user", "u"), (5, 3, "assistant", "same"),
    ]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r.conv_id: r for r in chat_format.read_formatted(spark, chat_format.write_formatted(df, f"{tmp_path}/out")).collect()}
    sha = lambda t: hashlib.sha256(t.encode()).hexdigest()
    assert got[1].turns_sha256 == sha("user\n\nassistant\na\\b \\[INST] </s>\n") and got[1].loss_sha256 == sha("a\\b \\[INST] </s>") and got[1].valid
    assert not got[2].valid and not got[3].valid and got[3].n_turns == 2 and got[3].turns_sha256 == sha("\ny\n\ny\n")
    assert got[None].turns_sha256 == sha("system\ns\nuser\nq\n") and got[None].loss_chars == 0 and not got[None].valid
    assert got[4].turns_sha256 == sha("tool<</ROLE>>\nz<<ROLE>>\n") and got[5].loss_sha256 == sha("samesame") and got[5].valid


def test_key_structure():
    own = bytes.fromhex("302e020100300506032b657004220420" + "cd" * 32)
    assert secret_scan.is_der_key(own) and not secret_scan.is_der_key(own[:-1]) and not secret_scan.is_der_key(own + b"\0")
    assert not secret_scan.is_der_key(b"\x30\x80") and secret_scan.der_items(b"\x02\x84\xff\xff\xff\xff", 0, 6) is None
    assert not secret_scan.is_signed_header("bm90IGpzb24") and not secret_scan.is_signed_header("eyJhIjoxfQ")
    frame = lambda b: len(b).to_bytes(4, "big") + b
    assert secret_scan.is_ssh_key(frame(b"ssh-ed25519") + frame(b"k" * 32)) and not secret_scan.is_ssh_key(frame(b"ssh-ed25519") + frame(b"k" * 32)[:-2])


def test_segment_reads_one_document():
    docs = [np.arange(n, dtype="<u4").tobytes() for n in (5, 0, 900)]
    import zstandard

    frames = [zstandard.ZstdCompressor().compress(token_store.narrow(d, 2)) for d in docs]
    none = hashlib.sha256(b"").digest()
    own = token_store.Segment(token_store.pack_segment(2, none, 100, [7, None, 9], [5, 0, 900], frames), {none: b""})
    assert own.doc_ids == [7, None, 9] and own.starts.tolist() == [100, 105, 105] and own.ids(2) == docs[2]


def test_store_range(spark, tmp_path):
    from roadmatch import _tokenizer_assets

    df = spark.createDataFrame([(i, f"text number {i}") for i in range(50)], "doc_id long, text string")
    folder = token_store.write(df, f"file://{tmp_path}/store", _tokenizer_assets.path("word_bpe_49k.json"), 2)
    assert sorted(r.doc_id for r in token_store.read(spark, folder, doc_ids=(10, 12)).collect()) == [10, 11, 12]


def test_seats_and_probabilities():
    rng = np.random.default_rng(1)
    c = np.array([0, 1, 2, 50, 100_000])
    t = pitman_yor.reseat(c, np.full(5, 1e-3), np.full(5, 50.0), 0.5, rng)
    assert t[0] == 0 and t[1] == 1 and (t <= c).all() and (t[1:] >= 1).all()
    s = pitman_yor.Spelling()
    cells, starts = pitman_yor.spelled([b"the", b"then", b"an", "é".encode(), pitman_yor.END])
    assert len(starts) == 5
    counts = np.bincount(cells, minlength=pitman_yor.SYMBOLS ** (pitman_yor.DEPTH + 1))
    for _ in range(3):
        s.sweep(counts, rng)
    p = s.predictive().reshape(-1, pitman_yor.SYMBOLS)
    assert np.allclose(p.sum(axis=1), 1.0) and (p > 0).all()


def test_filters_without_labels(spark):
    from pyspark.sql import functions as F

    df = spark.createDataFrame([(1, "some text", None, "x", 9)], "doc_id long, text string, lang string, source string, n_chars long")
    got = language_id.predict(df, language_id.fit(df, F.lit(True))).first()
    assert got.lang_pred == "und" and got.score == 0.0
