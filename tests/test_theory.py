"""Masks, FDs, lattice, group laws, chain traces: no Spark."""

import random

import pytest

from silofd.functions.attrs import FD, closure, expand, implies, minimal
from silofd.operators import elgamal
from silofd.operators.groups import TOY_256, FixedBase, Group, batch_inverse
from silofd.operators.mixing import Chain, SecretDealer, SumChain, ValueChain, token_divide, token_multiply
from silofd.operators.overlap import contribution, n_intersections
from silofd.plans.lattice import Lattice, search
from silofd.plans.ledger import Ledger
from silofd.plans.uses import bcnf_violations, decompose, reduce_grouping

G = Group.profile("toy256")


def test_fd_relations():
    f, g = FD(2, 0b01), FD(2, 0b11)
    assert g.specialises(f) and g.strictly_specialises(f) and f.specialises(f) and not f.strictly_specialises(f)
    assert FD(0, 0b1).is_trivial
    assert minimal([f, g, FD(0, 0b1)]) == {f}
    assert closure(0b001, [FD(1, 0b001), FD(2, 0b010)]) == 0b111
    assert implies([FD(1, 0b001), FD(2, 0b010)], FD(2, 0b001))
    assert expand([f], 3) == {f, g}


def test_lattice_sizes_and_orders():
    assert len(Lattice(5).all_edges()) == 75
    assert len(Lattice(5, allow_empty_lhs=True).all_edges()) == 80
    true = {FD(0, 0b110), FD(3, 0b001), FD(2, 0b1010)}
    valid = lambda edges: [e for e in edges if any(e.specialises(t) for t in true)]
    assert search(Lattice(4), valid)[0] == true == search(Lattice(4), valid, "depth")[0]


def test_contributions_equal_closed_form():
    assert [contribution(k) for k in range(1, 12)] == [k - 1 for k in range(1, 12)]
    assert [n_intersections(m) for m in (2, 3, 4, 6, 8)] == [1, 4, 11, 57, 247]


def test_groups():
    assert TOY_256.bit_length() == 256
    for name in ("toy256", "modp2048", "modp3072"):
        g = Group.profile(name)
        assert pow(g.g, g.q, g.p) == 1 and pow(3, g.p - 1, g.p) == 1 and pow(3, g.q - 1, g.q) == 1
    v = G.hash_to_group(b"x", b"t")
    assert pow(v, G.q, G.p) == 1 and v != G.hash_to_group(b"x", b"u")
    fixed = FixedBase(G.g, G.p, 256)
    for e in (0, 1, 5, 2**200 + 7, 2**255 - 1):
        assert fixed.pow(e) == pow(G.g, e, G.p)
    values = [3, 5, 7, 11]
    assert [a * b % G.p for a, b in zip(values, batch_inverse(values, G.p), strict=True)] == [1] * 4


def test_elgamal_round_trip_and_products():
    k = elgamal.keygen(G, b"s", 1)
    a, b = G.hash_to_group(b"a"), G.hash_to_group(b"b")
    ca, cb = elgamal.encrypt(G, a, k.public, 11), elgamal.encrypt(G, b, k.public, 12)
    assert elgamal.decrypt(G, ca, k.private) == a
    assert elgamal.decrypt(G, elgamal.multiply(G, ca, cb), k.private) == a * b % G.p
    again = elgamal.rerandomise(G, ca, k.public, 99)
    assert again != ca and elgamal.decrypt(G, again, k.private) == a
    assert elgamal.encrypt(G, a, k.public, 13) != ca


def test_chain_trace_equals_exponents():
    """Every hop: c1 = g^E and c2 = v^S g^(E * keys still to come)."""
    chain = Chain(G, 3, b"seed").start("run")
    v, r = G.hash_to_group(b"value"), 12345
    c = elgamal.encrypt(G, v, chain.ring.after(-1), r)
    e, s = r, 1
    for i, w in enumerate(chain.workers):
        draw = 1000 + i
        c = chain.hop(w, c, draw)
        s, rest = s * w.share % G.q, sum(x.keys.private for x in chain.workers[i + 1 :])
        e = (e * w.share + (draw if i < 2 else 0)) % G.q
        if i < 2:
            assert c[0] == pow(G.g, e, G.p)
        assert c[1] == pow(v, s, G.p) * pow(G.g, e * rest % G.q, G.p) % G.p
    assert c[1] == pow(v, chain.exponent, G.p)


@pytest.mark.parametrize("workers", [1, 2, 5])
def test_tokens(workers):
    chain = ValueChain(G, workers, b"seed").start("run")
    assert chain.token(b"a", source=1) == chain.token(b"a", source=2) != chain.token(b"b")
    assert ValueChain(G, workers, b"seed").start("other").token(b"a") != chain.token(b"a")
    a, b = chain.token(b"a"), chain.token(b"b")
    assert token_divide(G, token_multiply(G, a, b), b) == a


def test_sign_does_not_collide():
    chain = Chain(G, 2, b"s").start("r")
    assert pow(7, chain.exponent, G.p) != pow(-7 % G.p, chain.exponent, G.p)


@pytest.mark.parametrize("workers", [1, 3])
def test_sum_chain(workers):
    chain = SumChain(G, workers, b"s").start("r")
    assert chain.is_zero([3, -5, 2]) and not chain.is_zero([3, -5, 1])
    assert chain.equal(4, 4) and not chain.equal(4, 5)
    assert chain.sum_equals([1, 2, 3], 6) and chain.sums_equal([1, 5], [2, 4]) and not chain.sums_equal([1], [2])
    assert chain.tally.modexp["hops"] % (5 * workers - 3) == 0


def test_parallel_chains_share_one_exponent():
    for lengths in ([1, 2], [2, 3, 4]):
        shares = SecretDealer(G, b"d").deal(lengths, "run")
        products = set()
        for s in shares:
            m = 1
            for x in s:
                m = m * x % G.q
            products.add(m)
        assert len(products) == 1


def test_ledger_byte_model():
    led = Ledger("union")
    led.value_chain(4516, 3)
    led.sum_chain(75, 4, 3)
    assert 12.4e6 < led.bytes < 12.6e6
    assert led.modexp == 4516 * 14 + 75 * (12 + 12)
    votes = Ledger("congenial")
    votes.sum_chain(75, 4, 3)
    assert votes.bytes == 75 * 13 * 384
    less = Ledger("last")
    less.value_chain(10, 3, "last_worker")
    assert less.elements == 60


def test_normal_form_and_grouping():
    fds = [FD(1, 0b0001), FD(2, 0b0010), FD(3, 0b0100)]
    assert bcnf_violations(fds, 4)
    parts = decompose(fds, 4)
    assert all(p.bit_count() <= 2 for p in parts)
    assert reduce_grouping("abcd", ["a", "b", "c", "d"], fds) == ["a"]


def test_random_minimal_is_idempotent():
    rnd = random.Random(1)
    fds = {FD(rnd.randrange(5), rnd.randrange(1, 32)) for _ in range(60)}
    assert minimal(minimal(fds)) == minimal(fds)
