import os

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from axiscube.llm.token_counts import Automaton, count_tokens, greedy_count, vocabulary

PATH = "/opt/tokenizers/piece_bpe_32k.model"


@settings(max_examples=300, deadline=None)
@given(st.sets(st.text("abc", min_size=1, max_size=5), max_size=12), st.sets(st.text("abc", min_size=1, max_size=5), max_size=12), st.lists(st.text("abcd", max_size=12), max_size=8))
def test_counts_equal_greedy_matching(first, later, words):
    machine = Automaton(first, later)
    for w in words:
        assert machine.count(w) == greedy_count(w, first, later)


@pytest.mark.skipif(not os.path.exists(PATH), reason="no vocabulary files")
def test_a_public_vocabulary(make, sf, spark):
    first, later = vocabulary(PATH)
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(40)
    for r in count_tokens(docs, first, later).collect():
        counts = [greedy_count("▁" + w, first, later) for w in r["text"].encode().decode().replace("\x0b", " ").split(" ") for w in w.split() if w]
        assert r["n_words"] == len(counts) and r["n_tokens"] == sum(1 if c < 0 else c for c in counts) and r["n_unknown"] == counts.count(-1)


def test_odd_rows(odd, empty):
    first, later = {"▁a", "▁b", "▁word"}, {"x"}
    rows = {(r["doc_id"], r["n_chars"]): r for r in count_tokens(odd, first, later).collect()}
    assert (rows[1, 0]["n_words"], rows[1, 0]["n_tokens"]) == (0, 0)
    assert (rows[5, 7]["n_words"], rows[5, 7]["n_tokens"], rows[5, 7]["n_unknown"]) == (4, 4, 2)
    assert rows[4, 150_000]["n_tokens"] == 30_000
    assert count_tokens(empty, first, later).isEmpty()


def test_other_vocabulary_files(tmp_path):
    (tmp_path / "a.json").write_text('{"un": 0, "##able": 1, "##aff": 2}')
    first, later = vocabulary(str(tmp_path / "a.json"))
    assert Automaton(first, later).count("unaffable") == 3 and Automaton(first, later).count("able") == -1
    (tmp_path / "b.json").write_text('{"model": {"vocab": {"un": 0, "able</w>": 1}}}')
    first, later = vocabulary(str(tmp_path / "b.json"))
    assert Automaton(first, later).count("unable") == 2
