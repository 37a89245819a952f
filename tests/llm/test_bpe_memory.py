import pyarrow as pa

from ringjoin.llm import bpe


def test_a_batch_is_encoded_some_bytes_at_a_time():
    """Every row once and in order, at most so many bytes of text together; longer texts alone, nulls and empty texts anywhere."""
    texts = [None, "", "aé" * 10, "b" * 95, None, "c" * 300, "d", "", None, *["e" * 40] * 7]
    whole = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], ["k", "t"])
    for b in (whole, whole.slice(2, 9), whole.slice(0, 0)):
        got = list(bpe.some(b, 100))
        assert [x for g in got for x in g.to_pylist()] == b.to_pylist()
        assert all(g.num_rows == 1 or sum(len((t or "").encode()) for t in g.column(1).to_pylist()) <= 100 for g in got)
    assert len(list(bpe.some(whole, 100))) > 4


def test_ids_as_text_become_lists():
    ids, n = bpe.id_lists(["", "7 48000 3", "", "5"])
    assert ids.to_pylist() == [[], [7, 48000, 3], [], [5]] and n.to_pylist() == [0, 3, 0, 1] and bpe.id_lists([])[0].to_pylist() == []
