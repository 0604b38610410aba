"""Powers of big numbers modulo two odd numbers at once: by the OpenSSL beside Python where it is found, else by Python's own integers."""

from __future__ import annotations

import ctypes
from functools import lru_cache
from threading import Lock

_V, _I, _C = ctypes.c_void_p, ctypes.c_int, ctypes.c_char_p
_SIGNS = {
    "BN_new": (_V, []), "BN_CTX_new": (_V, []), "BN_MONT_CTX_new": (_V, []), "BN_MONT_CTX_set": (_I, [_V] * 3), "BN_bin2bn": (_V, [_C, _I, _V]), "BN_bn2binpad": (_I, [_V, _C, _I]),
    "BN_div": (_I, [_V] * 5), "BN_mod_mul": (_I, [_V] * 5), "BN_mod_exp_mont": (_I, [_V] * 6),
}


@lru_cache(maxsize=1)
def _library():
    for name in ("libcrypto.so.3", "libcrypto.so"):
        try:
            lib = ctypes.CDLL(name)
            for f, (out, args) in _SIGNS.items():
                getattr(lib, f).restype, getattr(lib, f).argtypes = out, args
            return lib
        except (OSError, AttributeError):
            continue
    return None


class Plain:
    """With Python's integers."""

    def __init__(self, moduli: tuple[int, int], exponents: tuple[int, int]):
        self.moduli, self.exponents = moduli, exponents

    def chained(self, xs: list[bytes], shift: int) -> list[int]:
        """For each modulus, the product of the numbers, each to the power of 2 ** (shift * its place), to the power of the exponent."""
        return [self._chained(xs, shift, m, e) for m, e in zip(self.moduli, self.exponents, strict=True)]

    @staticmethod
    def _chained(xs: list[bytes], shift: int, m: int, e: int) -> int:
        out = 1
        for x in reversed(xs):
            out = pow(out, 1 << shift, m) * int.from_bytes(x, "big") % m
        return pow(out, e, m)


class Native:
    """The same with OpenSSL's numbers, which stay there from one step to the next."""

    def __init__(self, moduli: tuple[int, int], exponents: tuple[int, int], lib):
        self.lib, self.lock = lib, Lock()
        self.ctx, self.x = self._must(lib.BN_CTX_new()), self._must(lib.BN_new())
        self.m, self.e = [self._of(m) for m in moduli], [self._of(e) for e in exponents]
        self.out, self.mont = [self._must(lib.BN_new()) for _ in moduli], [self._must(lib.BN_MONT_CTX_new()) for _ in moduli]
        for mont, m in zip(self.mont, self.m, strict=True):
            self._must(lib.BN_MONT_CTX_set(mont, m, self.ctx))
        self.shifts: dict[int, int] = {}
        self.raw = ctypes.create_string_buffer((max(moduli).bit_length() + 7) // 8)

    def _of(self, v: int) -> int:
        raw = v.to_bytes((v.bit_length() + 7) // 8, "big")
        return self._must(self.lib.BN_bin2bn(raw, len(raw), None))

    @staticmethod
    def _must(done: int | None) -> int:
        if not done or done < 0:
            raise ArithmeticError("OpenSSL failed on a big number")
        return done

    def _load(self, x: bytes, to: int, k: int) -> None:
        self._must(self.lib.BN_bin2bn(x, len(x), to))
        self._must(self.lib.BN_div(None, to, to, self.m[k], self.ctx))

    def chained(self, xs: list[bytes], shift: int) -> list[int]:
        lib, ctx = self.lib, self.ctx
        with self.lock:
            if shift not in self.shifts:
                self.shifts[shift] = self._of(1 << shift)
            for k, (out, m, e, mont) in enumerate(zip(self.out, self.m, self.e, self.mont, strict=True)):
                self._load(xs[-1], out, k)
                for x in reversed(xs[:-1]):
                    self._must(lib.BN_mod_exp_mont(out, out, self.shifts[shift], m, ctx, mont))
                    self._load(x, self.x, k)
                    self._must(lib.BN_mod_mul(out, out, self.x, m, ctx))
                self._must(lib.BN_mod_exp_mont(out, out, e, m, ctx, mont))
            return [self._read(x) for x in self.out]

    def _read(self, x: int) -> int:
        self._must(self.lib.BN_bn2binpad(x, self.raw, len(self.raw)))
        return int.from_bytes(self.raw.raw, "big")


@lru_cache(maxsize=8)
def powers(moduli: tuple[int, int], exponents: tuple[int, int]) -> Plain | Native:
    """Kept between the tasks of a Python worker."""
    lib = _library()
    return Native(moduli, exponents, lib) if lib else Plain(moduli, exponents)
