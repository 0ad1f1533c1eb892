"""Byte BPE: each distinct part of the texts goes to the library once, whatever stands around it."""

import base64
import random

from freqstream import _tokenizer_assets
import pytest
import tiktoken

from freqstream.llm import bpe

FILE = "byte_bpe_multi_50k.tiktoken"


@pytest.fixture(scope="module")
def reference_encoder():
    with open(_tokenizer_assets.path(FILE), "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


class Counted:
    """The library's encoder, with a count of the characters that it got."""

    def __init__(self, encoder):
        self.encoder, self.characters = encoder, 0

    def encode_batch_fast(self, texts, **how):
        self.characters += sum(map(len, texts))
        return self.encoder.encode_batch_fast(texts, **how)


def odd_texts(n, seed=0):
    rng = random.Random(seed)
    blanks = [" ", " ", "  ", "\n", "\r\n", "\t", *map(chr, (0x0B, 0x1C, 0x85, 0xA0, 0x1680, 0x180E, 0x2003, 0x200B, 0x2028, 0x3000, 0xFEFF))]
    signs = ["a", "Zb", "7", ".", "'s", "é", "日", chr(0x301), *blanks]
    return ["".join(rng.choices(signs, k=rng.randrange(60))) for _ in range(n)]


def test_a_repeated_part_goes_to_the_library_once(reference_encoder):
    own = bpe.BytePieces(bpe._path(FILE))
    own.encoder = Counted(own.encoder)
    words = ["".join(random.Random(i).choices("etaoinsrhé", k=7)) for i in range(200)]
    rng = random.Random(1)
    texts = [" ".join(rng.choices(words, k=300)) for _ in range(100)]
    for _ in range(2):
        assert [x.tolist() for x in own.encode(texts)] == [reference_encoder.encode_ordinary(t) for t in texts]
    assert own.encoder.characters < sum(map(len, texts)) / 50


def test_parts_start_where_pieces_start(reference_encoder):
    own = bpe.BytePieces(bpe._path(FILE))
    texts = odd_texts(3000)
    assert sum(len(bpe.PART.split(t)) for t in texts) > 10_000
    for _ in range(2):
        assert [x.tolist() for x in own.encode(texts)] == [reference_encoder.encode_ordinary(t) for t in texts]


def test_full_dictionary_and_groups_leave_the_ids_as_they_are(reference_encoder, monkeypatch):
    monkeypatch.setattr(bpe, "KEEP", 60)
    monkeypatch.setattr(bpe, "GROUP", 200)
    own = bpe.BytePieces(bpe._path(FILE))
    rng = random.Random(2)
    texts = odd_texts(300, seed=3) + [" ".join(rng.choices("ab", k=3)) + " " + "x" * 100 + "\n" + "日本" * 80 for _ in range(50)]
    rng.shuffle(texts)
    assert [x.tolist() for x in own.encode(texts)] == [reference_encoder.encode_ordinary(t) for t in texts]
    assert own.before and len(own.known) < 200 and max(map(len, [*own.known, *own.before])) <= bpe.LONGEST


def test_a_rank_file_without_some_bytes(tmp_path):
    file = tmp_path / "few.tiktoken"
    file.write_bytes(b"".join(base64.b64encode(p) + b" %d\n" % r for r, p in enumerate([b"a", b"b", b" ", b"ab", b" ab"])))
    own = bpe.BytePieces(str(file))
    texts = ["ab xab ab", "a ab ab\n"]
    assert [x.tolist() for x in own.encode(texts)] == [one.ids for one in own.encoder.encode_batch(texts)] == [[3, 4, 4], [0, 4, 4]]
