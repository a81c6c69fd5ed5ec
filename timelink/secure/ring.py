"""A somewhat homomorphic scheme over polynomials modulo x**n + 1, for one product: inner products of packed bit vectors.

Bits packed forward are coefficients 0, 1, ...; packed backward they are reversed and negated where the ring wraps, so the
constant coefficient of the product is the number of common bits. Key switching isn't needed for one product: a product has
three parts. Parameters serve simulation, not protection."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


LIMB = 15  # bits: sums of products of limbs stay far below the 53 bits of a double


def _limbs(v: np.ndarray) -> np.ndarray:
    """Transforms of the four 15-bit limbs of coefficients below 2**60."""
    return np.fft.rfft([(v.astype(np.int64) >> LIMB * i) & ((1 << LIMB) - 1) for i in range(4)], 2 * len(v))


def _joined(x: np.ndarray, y: np.ndarray, q: int) -> np.ndarray:
    """Product modulo x**n + 1 and q from transforms; the coefficients come back as integers."""
    n = x.shape[1] - 1
    raw = np.rint(np.fft.irfft([sum(x[i] * y[k - i] for i in range(max(0, k - 3), min(k, 3) + 1)) for k in range(7)], 2 * n)).astype(np.int64)
    c = raw[:, :n] - raw[:, n:]
    twos = [c[k] + (c[k + 1] << LIMB) for k in (0, 2, 4)] + [c[6]]
    return sum(w.astype(object) << 2 * LIMB * k for k, w in enumerate(twos)) % q


def _times(a: np.ndarray, b: np.ndarray, q: int) -> np.ndarray:
    """Product modulo x**n + 1 and q: exact transforms of limbs, or integers where coefficients don't fit a word."""
    if q.bit_length() > 4 * LIMB:
        return _times_integers(a, b, q)
    return _joined(_limbs(a), _limbs(b), q)


def _times_integers(a: np.ndarray, b: np.ndarray, q: int) -> np.ndarray:
    """The same as one big-integer product of the packed coefficients."""
    n = len(a)
    width = 2 * q.bit_length() + n.bit_length() + 1
    size = -(-width // 8)
    pack = lambda v: int.from_bytes(b"".join(int(x).to_bytes(size, "little") for x in v), "little")
    raw = (pack(a) * pack(b)).to_bytes(2 * n * size, "little")
    c = [int.from_bytes(raw[i * size : (i + 1) * size], "little") for i in range(2 * n)]
    return np.array([(c[i] - c[i + n]) % q for i in range(n)], dtype=object)


@dataclass
class Cipher:
    parts: tuple
    kept: tuple | None = None

    def limbs(self) -> tuple:
        if self.kept is None:
            self.kept = tuple(_limbs(p) for p in self.parts)
        return self.kept


class RingScheme:
    def __init__(self, n: int = 1024, t: int = 2048, q_bits: int = 60, seed: int | None = None):
        """A seed makes tests repeatable; without one, keys and noise are the system's randomness, drawn anew in each process."""
        self.n, self.t, self.q, self.seed = n, t, (1 << q_bits) - 93, seed
        self.rng, self.turned = np.random.default_rng(seed), None
        self.secret = self._small()
        a, e = self._uniform(), self._small()
        self.public = ((-(_times(a, self.secret, self.q) + t * e)) % self.q, a)

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k != "rng"}

    def __setstate__(self, state: dict) -> None:
        self.__dict__ |= state
        self.rng = np.random.default_rng(self.seed)

    def _small(self) -> np.ndarray:
        return self.rng.integers(-1, 2, self.n).astype(object) % self.q

    def _signed_small(self) -> np.ndarray:
        return self.rng.integers(-1, 2, self.n).astype(object)

    def _uniform(self) -> np.ndarray:
        return np.array([int(x) << 30 | int(y) for x, y in self.rng.integers(0, 1 << 30, (self.n, 2))], dtype=object) % self.q

    def encrypt(self, m: np.ndarray) -> Cipher:
        u, e1, e2 = self._small(), self._signed_small(), self._signed_small()
        b, a = self.public
        return Cipher(((_times(b, u, self.q) + self.t * e1 + m) % self.q, (_times(a, u, self.q) + self.t * e2) % self.q))

    def multiply(self, x: Cipher, y: Cipher) -> Cipher:
        (a, b), (c, d) = x.parts, y.parts
        return Cipher((_times(a, c, self.q), (_times(a, d, self.q) + _times(b, c, self.q)) % self.q, _times(b, d, self.q)))

    def decrypt(self, x: Cipher) -> np.ndarray:
        total, power = np.zeros(self.n, dtype=object), None
        for part in x.parts:
            total = (total + (part if power is None else _times(part, power, self.q))) % self.q
            power = self.secret if power is None else _times(power, self.secret, self.q)
        centred = np.array([v - self.q if v > self.q // 2 else v for v in total], dtype=object)
        return centred % self.t

    def pack_forward(self, ones: list[int]) -> np.ndarray:
        m = np.zeros(self.n, dtype=object)
        m[list(ones)] = 1
        return m

    def pack_backward(self, ones: list[int]) -> np.ndarray:
        m = np.zeros(self.n, dtype=object)
        for i in ones:
            m[(-i) % self.n] = 1 if i == 0 else self.q - 1
        return m

    def dot(self, forward: Cipher, backward: Cipher) -> int:
        """Common ones of two packed vectors: the constant coefficient of the decrypted product. Transforms of a ciphertext are kept with
        it, since it meets many others, and only the one coefficient is decrypted."""
        if self.q.bit_length() > 4 * LIMB:
            return int(self.decrypt(self.multiply(forward, backward))[0])
        (a, b), (c, d) = forward.limbs(), backward.limbs()
        parts = _joined(a, c, self.q), (_joined(a, d, self.q) + _joined(b, c, self.q)) % self.q, _joined(b, d, self.q)
        one, two = self._turned()
        v = (int(parts[0][0]) + int(parts[1].dot(one)) + int(parts[2].dot(two))) % self.q
        return (v - self.q if v > self.q // 2 else v) % self.t

    def _turned(self) -> tuple[np.ndarray, np.ndarray]:
        """The secret and its square, turned so that an inner product with them is the constant coefficient of a product."""
        if self.turned is None:
            turn = lambda s: np.concatenate([s[:1], -s[:0:-1]])
            self.turned = turn(self.secret), turn(_times(self.secret, self.secret, self.q))
        return self.turned
