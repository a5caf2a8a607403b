"""ElGamal in a group: keys, encryption under one or several keys, decryption, re-randomisation, products."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from math import prod

from .groups import Group, power

Pair = tuple[int, int]


@dataclass(frozen=True)
class KeyPair:
    private: int
    public: int


def keygen(group: Group, seed: bytes, *parts: object) -> KeyPair:
    x = group.secret(seed, "key", *parts)
    return KeyPair(x, power(group.g, x, group.p))


def joint_key(group: Group, publics: Iterable[int]) -> int:
    """The product of public keys: encrypting under it wraps a value in every owner's layer at once."""
    return prod(publics, start=1) % group.p


def encrypt(group: Group, v: int, public: int, r: int) -> Pair:
    return power(group.g, r, group.p), v * power(public, r, group.p) % group.p


def decrypt(group: Group, c: Pair, private: int) -> int:
    """Strips one owner's layer from the second component."""
    return c[1] * pow(power(c[0], private, group.p), -1, group.p) % group.p


def multiply(group: Group, a: Pair, b: Pair) -> Pair:
    return a[0] * b[0] % group.p, a[1] * b[1] % group.p


def rerandomise(group: Group, c: Pair, public: int, r: int) -> Pair:
    return multiply(group, c, encrypt(group, 1, public, r))


class KeyRing:
    """Before a run every role gets every public key: workers x (parties + workers - 1) elements travel."""

    def __init__(self, group: Group, keys: list[KeyPair]) -> None:
        self.group, self.publics = group, [k.public for k in keys]

    def after(self, worker: int) -> int:
        """The joint key of the workers behind one (all workers for -1)."""
        return joint_key(self.group, self.publics[worker + 1 :])

    def elements_sent(self, parties: int) -> int:
        return len(self.publics) * (parties + len(self.publics) - 1)
