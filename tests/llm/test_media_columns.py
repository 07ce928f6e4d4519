import hashlib
import zlib

import numpy as np
import pyarrow as pa
from pyarrow.fs import FileSelector

from keyloom.llm import media_columns as m
from keyloom.llm.common import workspace


def test_round_trip(docs, nasty):
    rows = m.digests(m.media_table(docs)).collect()
    assert len(rows) == len(nasty)
    want = sorted((str(i), hashlib.sha256(m.payload_of(t)).hexdigest(), len((t or "").encode())) for i, t in nasty)
    assert sorted((str(r["doc_id"]), r["payload_sha256"], r["n_bytes"]) for r in rows) == want
    for r in rows:
        assert r["payload_bytes"] % 576 == 0 and r["payload_bytes"] > 0 and r["media_bytes"] == r["payload_bytes"] + 44
    one = m.payload_of("one")
    assert {r["tail_crc32"] for r in rows if r["doc_id"] == 10} == {zlib.crc32(one[-32:])}
    by = {}
    for r in rows:
        assert by.setdefault(r["payload_sha256"], r["feature"]) == r["feature"]


def test_empty(none):
    assert m.digests(m.media_table(none)).count() == 0


def test_resampling_keeps_tones():
    for f in (200, 440, 1500):
        y = m.resample(np.sin(2 * np.pi * f * np.arange(8000) / 8000).astype(np.float32))
        assert len(y) == 6400 and np.abs(np.fft.rfft(y)).argmax() == f
        assert abs(y[500:-500].max() - 1) < 0.05
    high = m.resample(np.sin(2 * np.pi * 3700 * np.arange(8000) / 8000).astype(np.float32))
    assert np.abs(high[500:-500]).max() < 0.6


def test_hysteresis():
    db = np.array([0, 0, 5, 0.5, -0.5, 5, -3, 0, 0, 0, -3, 0, 4], float)
    assert m.active(db) == [(2, 6), (12, 13)]
    assert m.active(np.zeros(5)) == []


def test_tensors(docs, spark, nasty):
    files = m.write_tensors(m.media_table(docs), workspace(spark, "tensors")).collect()
    assert sum(f["n_docs"] for f in files) == len(nasty)
    fs, path = m.filesystem(files[0]["path"])
    with fs.open_input_file(path) as source:
        table = pa.ipc.open_file(source).read_all()
    assert table.schema.field("log_mel").type.shape == [m.WINDOW, m.MELS]
    assert len(table) == files[0]["n_windows"]
    assert all(a < b for a, b in zip(table.column("from_s").to_pylist(), table.column("to_s").to_pylist()))


def test_query_stores_tensors(spark, small, monkeypatch):
    """The registered query leaves every text's tensors, spans and segments in files, and its digests are of those."""
    root = workspace(spark, "stored")
    monkeypatch.setattr(m, "workspace", lambda *_: root)
    monkeypatch.setattr(m, "FILE_WINDOWS", 100)
    rows = m.op2_media_columns(spark, small).collect()
    fs, path = m.filesystem(root)
    files = [f.path for f in fs.get_file_info(FileSelector(path, recursive=True)) if f.path.endswith(".arrow")]
    tables = []
    for file in files:
        with fs.open_input_file(file) as source:
            tables.append(pa.ipc.open_file(source).read_all())
    stored = pa.concat_tables(tables)
    texts = {r["doc_id"]: r["text"] for r in m.documents(spark, small).collect()}
    assert {r["doc_id"] for r in rows} == set(texts) == set(stored.column("doc_id").to_pylist())
    ids, starts = np.array(stored.column("doc_id").to_pylist()), np.array(stored.column("from_s"))
    tensors = stored.column("log_mel").combine_chunks().storage.flatten().to_numpy().reshape(-1, m.WINDOW, m.MELS)
    for r in rows[:20]:
        found = m.features(m.to_wave(m.payload_of(texts[r["doc_id"]])))
        own = np.flatnonzero(ids == r["doc_id"])
        own = own[np.argsort(starts[own])]
        assert np.array_equal(tensors[own], found["windows"])
        assert list(zip(starts[own], np.array(stored.column("to_s"))[own])) == found["spans"]
        assert r["feature"] == m.digest(found["windows"], found["spans"], found["segments"], found["frames"])
