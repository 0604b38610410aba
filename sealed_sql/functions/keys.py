"""Client-only key material.  Server-zone modules never import this one."""

from __future__ import annotations

import hashlib
import random
from dataclasses import dataclass
from functools import cache

from . import hom


@dataclass(frozen=True)
class KeyRing:
    """Keys derived from one master secret: one key per (family, scheme), so columns of a family can be joined."""

    master: bytes
    hom_bits: int = 1024

    def __repr__(self) -> str:
        return "KeyRing(...)"

    def derive(self, family: str, scheme: str) -> bytes:
        return hashlib.blake2b(f"{family}\0{scheme}".encode(), key=self.master[:64], digest_size=32).digest()

    def hom(self) -> hom.PrivateKey:
        return _hom(self.master, self.hom_bits)


@cache
def _hom(master: bytes, bits: int) -> hom.PrivateKey:
    return hom.keygen(bits, random.Random(hashlib.blake2b(b"hom", key=master[:64]).digest()))
