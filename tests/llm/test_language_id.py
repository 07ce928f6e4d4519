import numpy as np
import pyarrow as pa

from keyloom.llm import language_id as g
from keyloom.llm.common import column_bytes, documents
from keyloom.llm.queries import QUERIES


def test_edge_cases(docs, none, nasty):
    net = g.fit(docs)
    rows = g.predicted(docs, net).collect()
    assert len(rows) == len(nasty)
    for r in rows:
        assert 0 <= r["score"] <= 1 and r["lang_pred"] in {"en", "de", "und"}
    und = {r["doc_id"] for r in rows if r["lang_pred"] == "und"}
    assert {0, 1, 2, 8} <= und and 9 not in und
    assert g.predicted(none, net).count() == 0
    assert g.fit(none) is None
    assert {r["lang_pred"] for r in g.predicted(docs, None).collect()} == {"und"}


def test_windows_cover_all_bytes():
    raw, off = column_bytes(pa.array(["a" * 600, None, "", "Éß"]))
    x, before = g.windows_of(raw, off)
    assert np.diff(before).tolist() == [3, 0, 0, 1]
    assert x[3, :4].tolist() == list("éß".encode())


def test_tables_equal_convolution():
    net = g.ByteNet.fresh(["a", "b"])
    net.tables()
    x = np.random.default_rng(0).integers(0, 256, (5, g.LENGTH)).astype(np.uint8)
    e = net.embed[x]
    want = []
    for w, f in zip(g.WIDTHS, net.filters):
        n = x.shape[1] - w + 1
        want.append(sum(e[:, k : k + n] @ f[k] for k in range(w)).max(1))
    assert np.abs(net.pooled(x) - np.maximum(np.concatenate(want, 1) + net.bias, 0)).max() < 1e-4


def test_held_out_accuracy(spark, middle):
    rows = QUERIES["op4_language_id"](spark, middle).join(documents(spark, middle).select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert np.mean([r["lang"] == r["lang_pred"] for r in rows]) > 0.97
