"""Fingerprints against one computed with plain whole numbers, word by word and bin by bin."""

import random
import re

import numpy as np
import pyarrow as pa

from rankmerge.llm import fingerprints, textkernel

M = (1 << 64) - 1
WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def mixed(h: int) -> int:
    h ^= h >> 33
    h = h * 0xFF51AFD7ED558CCD & M
    h ^= h >> 33
    h = h * 0xC4CEB9FE1A85EC53 & M
    return h ^ h >> 33


def poly(values, base: int) -> int:
    return sum((v + 1) * pow(base, k, 1 << 64) for k, v in enumerate(values)) & M


def plain(text: str, k: int = 5, bins: int = 128) -> bytes:
    one, two = textkernel.BASES
    words = [mixed(poly(w, one) ^ (len(w) * 0xA24BAED4963EE407 & M)) for w in WORD.findall(text.encode())]
    if len(words) >= k:
        shingles = [mixed(poly(words[i : i + k], two)) for i in range(len(words) - k + 1)]
    else:
        shingles = [mixed((poly(words, two) + len(words)) & M)]
    least: dict[int, int] = {}
    for h in shingles:
        b = h >> 57
        least[b] = min(least.get(b, M), h)
    out = bytearray()
    for b in range(bins):
        pick, attempt = b, 0
        while pick not in least:
            attempt += 1
            pick = mixed((b * 0x2545F4914F6CDD1D + attempt) & M) % bins
        out.append(mixed(least[pick]) & 0xFF)
    return bytes(out)


def test_fingerprints_are_the_plain_ones():
    r = random.Random(3)
    texts = [" ".join("".join(r.choice("abcdé") for _ in range(r.randint(1, 6))) for _ in range(n)) for n in (0, 1, 4, 5, 6, 40, 900)]
    got = fingerprints.fingerprint(pa.array([*texts, None], pa.large_string()))
    assert [x.tobytes() for x in got] == [plain(t) for t in [*texts, ""]]


def test_likeness_is_the_corrected_share():
    a, b = (np.frombuffer(bytes(x), np.uint8).reshape(1, -1) for x in ([1] * 128, [1] * 64 + [2] * 64))
    assert fingerprints.likeness(a, b)[0] == (0.5 - 1 / 256) / (1 - 1 / 256)
