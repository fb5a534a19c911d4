"""Fingerprints of content, code and programs."""

import types

import pytest

from rederive.fingerprint.code import DynamicCodeError, code_closure, fp_code, impurities
from rederive.fingerprint.rabin import irreducible, polynomial, rabin
from rederive.plans.combine import aggregate
from rederive.plans.ir import canonical, fp_key, fp_program, from_json, is_cacheable, node, prefixes, to_json
from tests.code_fixtures import shapes

STREAM = node("stream", name="s", schema="{}")


def test_polynomials_are_irreducible():
    assert irreducible(0b111) and irreducible(0b1011) and not irreducible(0b101) and not irreducible(0b1111)
    assert irreducible(polynomial(64)) and irreducible(polynomial(128))


def test_concatenation_rule():
    for degree in (64, 128):
        r = rabin(degree)
        for a, b in ((b"", b"x"), (b"abc", b""), (b"\0\0", b"\0"), (b"hello ", b"world" * 100)):
            assert r.concat(r.of(a), r.of(b), len(b)) == r.of(a + b)
            assert r.after(r.of(a + b), r.of(a), len(b)) == r.of(b)
        assert r.of(b"\0") != r.of(b"\0\0") != r.of(b"")


def test_blocks_equal_the_plain_value():
    data = bytes(range(256)) * 100 + b"tail"
    assert rabin(64).of_large(data, 512) == rabin(64).of(data)


def names(fn):
    return {u.name.rsplit(".", 1)[-1] for u in code_closure(fn)}


def test_closure_reaches_what_is_called_and_nothing_else():
    got = names(shapes.outer)
    assert {"outer", "middle", "deepest", "RATE"} <= got and "unused_neighbour" not in got and "pure" not in got


def test_virtual_calls_reach_every_override():
    full = {u.name for u in code_closure(shapes.virtual)}
    assert {"tests.code_fixtures.shapes.Base.cost", "tests.code_fixtures.shapes.First.cost", "tests.code_fixtures.shapes.Second.cost"} <= full


def test_captured_values_and_defaults_count():
    assert fp_code(shapes.closing_over(1)) != fp_code(shapes.closing_over(2))
    assert fp_code(shapes.closing_over(1)) == fp_code(shapes.closing_over(1))
    before = fp_code(shapes.with_default)
    shapes.with_default.__defaults__ = ([1, 2, 3],)
    try:
        assert fp_code(shapes.with_default) != before
    finally:
        shapes.with_default.__defaults__ = ([1, 2],)


def test_a_change_far_below_changes_the_fingerprint():
    before = fp_code(shapes.outer)
    old = shapes.deepest
    shapes.deepest = types.FunctionType(shapes.pure.__code__, vars(shapes), "deepest")
    try:
        assert fp_code(shapes.outer) != before
    finally:
        shapes.deepest = old
    assert fp_code(shapes.outer) == before
    shapes.RATE = 4
    try:
        assert fp_code(shapes.outer) != before
    finally:
        shapes.RATE = 3


def test_unrelated_change_leaves_the_fingerprint_but_not_the_module_one():
    before = fp_code(shapes.outer)
    old = shapes.unused_neighbour
    shapes.unused_neighbour = shapes.pure
    try:
        assert fp_code(shapes.outer) == before
    finally:
        shapes.unused_neighbour = old
    assert fp_code(shapes.outer, whole_module=True) == fp_code(shapes.pure, whole_module=True)


def test_same_body_other_name_is_the_same_code():
    a = types.FunctionType(shapes.pure.__code__, vars(shapes), "pure")
    assert fp_code(a) == fp_code(shapes.pure)
    assert fp_code(shapes.twice) != fp_code(shapes.pure)


def test_recursion_lambda_partial():
    assert {"even", "odd"} <= names(shapes.even)
    assert "pure" in names(shapes.twice) and "pure" in names(shapes.part)
    assert any(u.name == "package numpy" for u in code_closure(shapes.uses_numpy))


def test_dynamic_code_is_refused_and_randomness_seen():
    for f in (shapes.evaluates, shapes.reflects):
        with pytest.raises(DynamicCodeError):
            fp_code(f)
    assert impurities(shapes.unsteady) and not impurities(shapes.outer)


def test_programs_are_told_apart_by_operators_and_not_by_data():
    a = aggregate(node("where", STREAM, pred="x > 1"), ["k"], {"n": ("count", "*")})
    b = aggregate(node("where", STREAM, pred="x > 2"), ["k"], {"n": ("count", "*")})
    other = aggregate(node("where", node("stream", name="t", schema="{}"), pred="x > 1"), ["k"], {"n": ("count", "*")})
    assert fp_program(a) != fp_program(b) and fp_program(a) == fp_program(other)
    assert fp_key(fp_program(a), ["1"]) != fp_key(fp_program(a), ["2"])
    assert from_json(to_json(a)) == a and canonical(from_json(to_json(a))) == canonical(a)
    assert [n.op for n in prefixes(a)] == ["select", "state", "where"]


def test_what_cant_be_kept():
    assert is_cacheable(node("where", STREAM, pred="x > 1"))[0]
    for bad in ("rand() > 0.5", "x < current_timestamp()", "first(x) > 1"):
        assert not is_cacheable(node("where", STREAM, pred=bad))[0]
    assert not is_cacheable(node("apply", STREAM, fn=shapes.evaluates, schema="x long", homomorphic=True))[0]
    assert not is_cacheable(node("apply", STREAM, fn=shapes.unsteady, schema="x long", homomorphic=True))[0]
