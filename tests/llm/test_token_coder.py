"""Round trips of the block coder at odd sizes, and the word cache under forced eviction."""

from __future__ import annotations

import numpy as np
import pytest

from echotrace.llm import token_files


@pytest.mark.parametrize(("n", "block"), [(0, 2048), (1, 2048), (17, 5), (1000, 64), (2049, 2048), (20000, 6000)])
@pytest.mark.parametrize("kind", ["skewed", "uniform", "constant"])
def test_blocks_round_trip(n, block, kind):
    rng = np.random.default_rng(n)
    ids = {"skewed": rng.zipf(1.3, n) % 49000, "uniform": rng.integers(0, 1 << 16, n), "constant": np.full(n, 65535)}[kind].astype(np.uint16)
    coded = token_files.encode_blocks(ids, block)
    assert (token_files.decode_blocks(coded, n, block) == ids).all()


@pytest.mark.parametrize("most", [2, 40, 1_300_000])
def test_cache_keeps_ids(monkeypatch, most):
    monkeypatch.setattr(token_files, "CACHE", most)
    encoder = token_files.WordEncoder(token_files.default_path(token_files.VOCABULARY))
    rng = np.random.default_rng(5)
    words = np.array([f"w{i}é it's{i}" for i in range(60)])
    for _ in range(6):
        texts = [" ".join(rng.choice(words, 30)), "", "\n\tÀ  it's  <|endoftext|>x"]
        raw = [t.encode() for t in texts]
        offsets = np.concatenate([[0], np.cumsum([len(r) for r in raw])])
        ids, sizes = encoder.encode(np.frombuffer(b"".join(raw), np.uint8), offsets)
        want = [encoder.library.encode(t, add_special_tokens=False).ids for t in texts]
        assert sizes.tolist() == [len(w) for w in want]
        assert ids.tolist() == sum(want, [])


def test_pieces_give_the_library_ids():
    encoder = token_files.WordEncoder(token_files.default_path(token_files.VOCABULARY))
    parts = ["it's", "'sfoo", "..'s", "'.s", "a1b22c", "Foo.BAR", "É1a.b", "J̌x", "ｱｲ٣", "x<|endoftext|>Y", "<|ENDOFTEXT|>", "<|startoftext|>", " ", "a b", "́x", "''LL'll", "x" * 40, "-" * 20, "İI", "Σς", "क़", "0", "$$$", "日本語 語", "éa1", "\x00a", "\U0001f600b"]
    rng = np.random.default_rng(6)
    texts = ["", "".join(parts), " ".join(parts)] + ["".join(p + rng.choice(["", " ", "\n", "　"]) for p in rng.choice(np.array(parts), 12)) for _ in range(300)]
    raw = [t.encode() for t in texts]
    offsets = np.concatenate([[0], np.cumsum([len(r) for r in raw])])
    ids, sizes = encoder.encode(np.frombuffer(b"".join(raw), np.uint8), offsets)
    want = [encoder.library.encode(t, add_special_tokens=False).ids for t in texts]
    assert sizes.tolist() == [len(w) for w in want]
    assert ids.tolist() == sum(want, [])
