from skewindex.llm.common import block_bytes, shard_count


def pieces(total):
    return (total // block_bytes(total) + 1) * shard_count(total, 6_000_000)


def test_pieces_grow_in_proportion_beyond_64_gb():
    for a, b in ((64e9, 1e12), (1e12, 100e12)):
        growth = pieces(int(b)) / pieces(int(a))
        assert 0.9 * b / a < growth < 1.1 * b / a
    assert pieces(int(100e12)) < 2e11


def test_blocks_and_shards_fit_a_task():
    for total in (0, 10**6, 5 * 10**8, 30 * 10**9, 10**12, 10**14):
        assert block_bytes(total) <= 320_000_000 and total / shard_count(total, 6_000_000) <= 240_000_000
    assert shard_count(0, 6_000_000) == 1 and shard_count(30 * 10**9, 6_000_000) == 5001
