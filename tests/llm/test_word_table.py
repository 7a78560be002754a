"""The flat word table against a dictionary."""

import random

import numpy as np
import pyarrow as pa

from lexassoc.llm.word_table import WordTable, hashes


def test_table_equals_a_dictionary():
    rng = random.Random(6)
    table, known = WordTable(), {}
    for _ in range(12):
        words = list({"".join(rng.choices("abcdé😀 ", k=rng.randint(0, 6))) for _ in range(1500)})
        a, b, size = hashes(pa.array(words))
        assert size.tolist() == [len(w.encode()) for w in words]
        slot = table.find(a, b)
        assert [s >= 0 for s in slot.tolist()] == [w in known for w in words]
        for w, s in zip(words, slot.tolist(), strict=True):
            if s >= 0:
                assert table.ids[table.start[s] : table.start[s] + table.size[s]].tolist() == known[w]
        new = np.flatnonzero(slot < 0)
        lists = {words[k]: [rng.randrange(1 << 31) for _ in range(rng.randint(0, 5))] for k in new.tolist()}
        sizes = np.array([len(lists[words[k]]) for k in new.tolist()], np.int64)
        start = table.put(np.array([x for k in new.tolist() for x in lists[words[k]]], np.uint32), sizes)
        table.add(a[new], b[new], start, sizes)
        known |= lists
        assert table.count == len(known)


def test_hashes_of_slices_and_places():
    words = pa.array(["x", "abc", "", "abc", "cab", "é", "0" * 64])
    a, b, _ = hashes(words)
    assert a[1] == a[3] and b[1] == b[3] and len(set(a.tolist())) == 6 and len(set(b.tolist())) == 6
    c, d, size = hashes(words.slice(1, 4))
    assert c.tolist() == a[1:5].tolist() and d.tolist() == b[1:5].tolist() and size.tolist() == [3, 0, 3, 3]
    assert len(hashes(pa.array([], pa.string()))[0]) == 0
