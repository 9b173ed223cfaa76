"""RSA signatures (PKCS#1 v1.5) over headers, on the driver, in plain Python."""

from __future__ import annotations

import hashlib
import json
import random
from dataclasses import dataclass
from functools import lru_cache

#: The DER prefixes that name a hash inside a signature.
PREFIX = {"sha256": "3031300d060960864801650304020105000420", "sha1": "3021300906052b0e03021a05000414"}


def _prime(bits: int, rng: random.Random) -> int:
    while True:
        n = rng.getrandbits(bits) | (3 << (bits - 2)) | 1
        if any(n % p == 0 for p in (3, 5, 7, 11, 13, 17, 19, 23, 29, 31, 37)) or n % 65537 == 1:
            continue
        d, s = n - 1, 0
        while d % 2 == 0:
            d, s = d // 2, s + 1
        for _ in range(24):
            x = pow(rng.randrange(2, n - 1), d, n)
            if x in (1, n - 1):
                continue
            for _ in range(s - 1):
                x = x * x % n
                if x == n - 1:
                    break
            else:
                break
        else:
            return n


@dataclass(frozen=True)
class PublicKey:
    n: int
    e: int = 65537

    @property
    def bytes(self) -> int:
        return (self.n.bit_length() + 7) // 8

    def accepts(self, header: dict, signature: str, how: str = "sha256") -> bool:
        try:
            s = int(signature, 16)
        except (TypeError, ValueError):
            return False
        return 0 < s < self.n and pow(s, self.e, self.n) == _padded(header, self.bytes, how)


@dataclass(frozen=True)
class Signer:
    public: PublicKey
    _d: int

    def sign(self, header: dict, how: str = "sha256") -> str:
        return f"{pow(_padded(header, self.public.bytes, how), self._d, self.public.n):x}"


def _padded(header: dict, size: int, how: str) -> int:
    text = json.dumps(header, sort_keys=True, separators=(",", ":")).encode()
    tail = bytes.fromhex(PREFIX[how]) + hashlib.new(how, text).digest()
    return int.from_bytes(b"\0\1" + b"\xff" * (size - len(tail) - 3) + b"\0" + tail, "big")


@lru_cache(maxsize=8)
def make_signer(seed: int = 7, bits: int = 2048) -> Signer:
    """A key pair that a seed fixes, for tests and experiments; real keys come from the owner's key store."""
    rng = random.Random(seed)
    p = q = _prime(bits // 2, rng)
    while q == p:
        q = _prime(bits // 2, rng)
    return Signer(PublicKey(p * q), pow(65537, -1, (p - 1) * (q - 1)))
