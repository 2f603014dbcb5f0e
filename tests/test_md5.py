"""The coins of many rows are hashed at once; they are those of MD5."""

import hashlib

import numpy as np

from reachcover.functions import hashing


def plain(tag, seed, *ids):
    return [int(hashlib.md5(f"{tag}|{seed}|{'|'.join(map(str, r))}".encode()).hexdigest()[:12], 16) for r in zip(*ids)]


def test_coins_are_md5(monkeypatch):
    rng = np.random.default_rng(0)
    edge = [0, 1, 9, 10, 11, 99, 100, 101, 999_999, 1_000_000, 2**31, 2**32, 10**17, 10**18 - 1, 10**18, 2**63 - 1]
    a, b, c = np.array(edge), rng.permutation(edge), rng.integers(0, 10**6, len(edge))
    for rows in (1, 3, 8192):
        monkeypatch.setattr(hashing, "MD5_ROWS", rows)
        for ids in ([a], [a, b], [c, a, c], [a, b, c], [c, c, c], [-a, b], [a[:0], b[:0]], [c.astype(np.int32), c.astype(np.uint64), c]):
            for tag, seed in (("ic", 42), ("lt", 1_000_045)):
                got = hashing.coins(tag, seed, *ids)
                assert got.dtype == np.int64 and got.tolist() == plain(tag, seed, *[i.tolist() for i in ids])


def test_message_lengths_up_to_a_block(monkeypatch):
    a = np.array([7, 10**17, 10**16])
    for fill in range(1, 20):
        ids = [a, a, np.array([10**fill - 1] * 3)]
        if 10**fill - 1 < 2**63:
            assert hashing.coins("ic", 42, *ids).tolist() == plain("ic", 42, *[i.tolist() for i in ids])


def test_no_call_for_each_coin(monkeypatch):
    monkeypatch.setattr(hashing.hashlib, "md5", None)
    assert len(hashing.coins("ic", 42, np.arange(20_000), np.arange(20_000), np.arange(20_000))) == 20_000
