"""The local engines against the plain evaluator on random trees, and the worked example."""

import random

import pytest

from treepaths.automaton import FC, FC_BACK, INVERT, NS, NS_BACK, Atom, TokenAutomaton
from treepaths.lang import AXES, PathSyntaxError, parse
from treepaths.plans.schedule import Move, Schedule, Start, any_legal, single
from treepaths.tree import SetEngine, Succinct, TokenEngine, Tree, encode, forward_only, naive, pointer_bytes, related, shred_html


def random_tree(rng, n=14):
    t, path = Tree(), [0]
    for _ in range(rng.randrange(n)):
        p = rng.choice(path)
        path = [*path[: path.index(p) + 1], t.add(rng.choice("abc"), p, rng.choice([None, "1", "x"]))]
    return t.close()


def random_path(rng, depth=2):
    out = ""
    for _ in range(rng.randint(1, 3)):
        out += f"/{rng.choice(AXES)}::{rng.choice('abc*')}" + (f"[{random_filter(rng, depth - 1)}]" if depth and rng.random() < 0.35 else "")
    return out


def random_filter(rng, depth):
    r = rng.random()
    if depth and r < 0.2:
        return f"({random_filter(rng, depth - 1)} or {random_filter(rng, depth - 1)})"
    if depth and r < 0.4:
        return f"{random_filter(rng, depth - 1)} and {random_filter(rng, depth - 1)}"
    if depth and r < 0.55:
        return f"not({random_filter(rng, depth - 1)})"
    return random_path(rng, max(0, depth - 1))[1:] + rng.choice(["", "", "=1", "='x'"])


@pytest.mark.parametrize("seed", range(300))
def test_engines_agree(seed):
    rng = random.Random(seed)
    t, steps = random_tree(rng), parse(random_path(rng))
    want = naive(t, steps)
    assert set(SetEngine(t).run(steps).tolist()) == want
    for strategy in ("top_down", "bottom_up", "minimum"):
        for memo in (True, False):
            assert TokenEngine(t, memo).run(steps, strategy) == want
    for start in range(1, len(steps) + 1):
        assert TokenEngine(t).run(steps, "fixed", start) == want
    packed = Succinct(encode(t))
    assert set(SetEngine(packed).run(steps).tolist()) == want and TokenEngine(packed).run(steps, "minimum") == want
    for _ in range(4):
        plan = any_legal(len(steps), rng)
        assert TokenEngine(rng.choice([t, packed]), rng.random() < 0.5).run(steps, plan) == want, plan
    for i, step in enumerate(steps, 1):  # starts in every filter that may hold one
        for k, f in enumerate(step.filters):
            for j in range(len(f.path)):
                assert TokenEngine(t).run(steps, single(i, len(steps), ((k, j),))) == want


@pytest.mark.parametrize("seed", range(100))
def test_succinct_and_axes(seed):
    t = random_tree(random.Random(seed))
    s = Succinct(encode(t))
    d = s.decode()
    assert (d.names, d.parent, d.value) == (t.names, t.parent, t.value)
    for v in range(len(t.names)):
        assert all(s.move(v, m) == t.move(v, m) for m in (FC, NS, FC_BACK, NS_BACK))
        if v:
            parts = [set(related(t, v, a)) for a in ("self", "ancestor", "descendant", "following", "preceding")]
            assert sorted(x for p in parts for x in p) == list(range(len(t.names)))


@pytest.mark.parametrize("seed", range(6))
def test_succinct_across_blocks(seed):
    """Deep, wide and mixed trees of several blocks."""
    rng = random.Random(seed)
    t, path = Tree(), [0]
    for _ in range(3000):
        depth = {0: len(path) - 1, 1: 0, 2: 1}.get(seed, rng.randrange(max(0, len(path) - 3), len(path)))
        depth = min(depth, len(path) - 1)
        path = [*path[: depth + 1], t.add(rng.choice("abcdefg"), path[depth], rng.choice([None, "é", "x" * 50]))]
    t.close()
    s = Succinct(encode(t))
    for v in rng.sample(range(3001), 500):
        assert all(s.move(v, m) == t.move(v, m) for m in (FC, NS, FC_BACK, NS_BACK)) and s.text(v) == t.text(v) and s.name(v) == t.names[v]
    assert all(s.named(x) == t.named(x) for x in "abcdefgz*") and s.nbytes() < 0.25 * pointer_bytes(t)


@pytest.mark.parametrize("fourth_below", [2, 3])
def test_worked_example(fourth_below):
    """Tokens of the worked example: from the target backwards, from the root forwards, their join, and the inner start."""
    t = Tree(["#root", *"aababab"], [-1, 0, 1, 2, fourth_below, 1, 5, 5], [None] * 8).close()
    steps = parse("//a/b")
    auto, e = TokenAutomaton(steps), TokenEngine(t)
    targets = e.create("b")
    assert targets == {3, 5, 7}
    up = e.fire(auto.atoms[1], {(v, v) for v in targets}, True, "a")
    assert up == {(2, 3), (1, 5)}
    down = e.fire(auto.atoms[0], {(0, 0)}, False, "a")
    assert down == {(0, 1), (0, 2), (0, 4), (0, 6)}
    assert e.join(down, up) == {(0, 3), (0, 5)} and (e.cost["joined"], e.cost["deleted"]) == (2, 6)
    for plan in (Schedule((Start(2), Move(2, True), Start(0), Move(1))), single(1, 2), single(2, 2), single(0, 2)):
        assert TokenEngine(t).pairs(steps, plan) == {(0, 3), (0, 5)}
    inner = TokenEngine(t)
    assert inner.run(steps, "minimum") == {3, 5} and inner.cost["created"] == 3  # b is rarer than a


def test_automata_invert():
    for axis in AXES:
        a = Atom(axis, "*")
        assert {(y, INVERT[m], x) for x, m, y in a.arrows(True)} == set(a.arrows())


def test_cache_saves_moves():
    t = Tree(["#root", *"a" * 60], list(range(-1, 60)), [None] * 61).close()
    on, off = TokenEngine(t, True), TokenEngine(t, False)
    assert on.run(parse("//a/ancestor::a"), "bottom_up") == off.run(parse("//a/ancestor::a"), "bottom_up")
    assert on.cost["moves_fired"] < off.cost["moves_fired"] / 2 and on.cost["cache_hits"] > 0


def test_soup_and_forward():
    t = shred_html('<ul><li>1<li>2<br></ul></b><!-- <p> --><script>"</p>"</script>')
    assert t.names[1:] == ["ul", "li", "li", "br", "script"] and t.parent[3] == 2
    assert forward_only(t, parse("//li//br")) == naive(t, parse("//li//br")) == {4}
    assert shred_html("").names == ["#root"]


@pytest.mark.parametrize("text", ["", "a/b", "/a[", "/a[b", "/x::a", "/a]", "//a[b=]"])
def test_syntax_errors(text):
    with pytest.raises(PathSyntaxError):
        parse(text)
