"""What workers keep between slices."""

from lazylink.llm import bpe


def test_remembered_pieces_are_few():
    encoder = bpe.TextEncoder(bpe.ByteBpe({bytes([b]): b for b in range(256)}), r"\d+")
    for at in range(0, 600_000, 50_000):
        encoder.encode_batch([" ".join(map(str, range(at, at + 50_000)))])
        assert len(encoder.places) <= 300_000
    flat, shown = encoder.encode_batch(["12 345"])[0]
    assert flat.tolist() == [49, 50, 51, 52, 53] and shown == "49 50 51 52 53"
