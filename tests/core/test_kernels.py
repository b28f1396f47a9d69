import math
import random
import time

import numpy as np
import pyarrow as pa
import pytest

from treematch.operators.lists import INF, Counters, Elements, SegmentCursor, SegmentTree
from treematch.operators.rescans import mpm_join, path_mpm, stack_join
from treematch.operators.sweeps import counted_merge, counted_paths, merge_branches, path_branches, path_sweep, twig_branches, twig_by_paths, twig_sweep, useless_solutions
from treematch.plans.pattern import ANY_DEPTH, CHILD, DESCENDANT, Edge, Shape, node, parse_twig, path


def elements(rows, label):
    rows = sorted(r for r in rows if r[3] == label)
    return Elements([r[0] for r in rows], [r[1] for r in rows], [r[2] for r in rows])


def brute(shape, lists):
    out = [()]
    for q in range(len(shape.names)):
        grown = []
        for t in out:
            for i in range(len(lists[q])):
                if q:
                    up, j = lists[shape.parent[q]], t[shape.parent[q]]
                    gap = lists[q].level[i] - up.level[j]
                    if not (up.left[j] < lists[q].left[i] and lists[q].right[i] < up.right[j] and shape.lo[q] <= gap <= shape.hi[q]):
                        continue
                grown.append((*t, i))
        out = grown
    return sorted(out)


def tree_of(text):
    """Rows (left, right, level, label) of a nested literal such as A(B,C(D))."""
    rows, stack, tick, name = [], [], 0, ""
    for ch in text + ",":
        if ch in "(,)":
            if name:
                tick += 1
                stack.append([tick, None, len(stack) + 1, name])
                name = ""
                if ch != "(":
                    tick += 1
                    stack[-1][1] = tick
                    rows.append(tuple(stack.pop()))
            if ch == ")" and stack:
                tick += 1
                stack[-1][1] = tick
                rows.append(tuple(stack.pop()))
        else:
            name += ch
    return rows


def lefts(lists, answers):
    return sorted(tuple(lists[q].left[i] for q, i in enumerate(a)) for a in answers)


def test_nested_chain_in_both_orders():
    rows = tree_of("A(B(A(B(C))))")
    s = path("A", "B", "C").shape()
    lists = [elements(rows, x) for x in "ABC"]
    got = [tuple(lists[q].left[i] for q, i in enumerate(a)) for a in path_sweep(s, lists, Counters())]
    assert got == [(1, 2, 5), (1, 4, 5), (3, 4, 5)]
    got = [tuple(lists[q].left[i] for q, i in enumerate(a)) for a in path_sweep(s, lists, Counters(), "root")]
    assert got == [(1, 2, 5), (1, 4, 5), (3, 4, 5)]
    assert lefts(lists, path_sweep(path("A", "B", "C", edge=CHILD).shape(), lists, Counters())) == [(3, 4, 5)]


def test_look_ahead_finds_an_extension_behind_the_head():
    rows = tree_of("A(B,D,C(D))")
    s = parse_twig("//A[.//B]//C//D").shape()
    lists = [elements(rows, x) for x in "ABCD"]
    assert lefts(lists, twig_sweep(s, lists, Counters())) == [(1, 2, 6, 7)]


def test_child_edges_may_cost_useless_solutions():
    rows = tree_of("A(A(B,C),B,C)")
    s = parse_twig("//A[B]/C").shape()
    lists = [elements(rows, x) for x in "ABC"]
    assert lefts(lists, twig_sweep(s, lists, Counters())) == [(1, 8, 10), (2, 3, 5)]
    s = parse_twig("//A[.//B]//C").shape()
    assert len(list(twig_sweep(s, lists, Counters()))) == 5


def test_a_node_in_several_lists_does_not_hold_itself():
    rows = tree_of("S(S(S))")
    e = elements(rows, "S")
    shape = lambda *edges: path(*(node(f"s{i}", test=lambda: None) for i in range(len(edges) + 1)), edge=edges[0]).shape()
    assert len(list(path_sweep(shape(DESCENDANT), [e] * 2, Counters()))) == 3
    assert len(list(path_sweep(shape(CHILD), [e] * 2, Counters()))) == 2
    assert len(list(path_sweep(shape(DESCENDANT, DESCENDANT), [e] * 3, Counters()))) == 1
    twig = Shape(("a", "b", "c"), (-1, 0, 0), (1, 1, 1), (ANY_DEPTH,) * 3, ((1, 2), (), ()))
    assert len(list(twig_sweep(twig, [e] * 3, Counters()))) == 5


def test_only_the_author_with_both_values_is_stacked():
    rows = [(6, 20, 3, "author"), (21, 35, 3, "author"), (36, 50, 3, "author"), (7, 9, 4, "fn"), (22, 24, 4, "fn"), (37, 39, 4, "fn"), (8, 8, 5, "jane"), (38, 38, 5, "jane"), (10, 12, 4, "ln"), (25, 27, 4, "ln"), (40, 42, 4, "ln"), (26, 26, 5, "doe"), (41, 41, 5, "doe")]
    s = parse_twig("//author[fn/jane][ln/doe]").shape()
    lists = [elements(rows, x) for x in ("author", "fn", "jane", "ln", "doe")]
    c = Counters()
    solved = twig_branches(s, lists, c)
    assert lefts(lists, merge_branches(s, solved, Counters())) == [(36, 37, 38, 40, 41)]
    assert c["branch_solutions"] == 2 and c["elements_read"] == len(rows) and c["peak_stack_author"] == 1
    assert sum(map(len, path_branches(s, lists, Counters()).values())) == 4


def test_exhausted_branch_does_not_stop_the_others():
    rows = tree_of("A(B(C),D,B,B,D)")
    s = parse_twig("//A[.//D]//B//C").shape()
    lists = [elements(rows, x) for x in "ADBC"]
    assert len(list(twig_sweep(s, lists, Counters()))) == 2


@pytest.mark.parametrize("fanout", [2, 3, 4, 16, 64, 1024])
def test_segment_cursor_visits_every_element(fanout):
    e = Elements(list(range(1, 200, 2)), list(range(2, 201, 2)), [1] * 100)
    tree, seen = SegmentTree(e, fanout), []
    c = SegmentCursor(tree, Counters())
    while c.left != INF:
        if c.leaf:
            seen.append(c.at)
            c.advance()
        else:
            c.drill()
    assert seen == list(range(100))
    tree.insert(50, 51, 2)
    assert all(max(tree.rights[0][i * fanout : (i + 1) * fanout]) == r for i, r in enumerate(tree.rights[1])) if tree.height > 1 else True


def random_case(rng):
    labels, n = "ABCD"[: rng.randint(1, 4)], rng.randint(1, 22)
    deep, kids, rows, tick = rng.choice([0.1, 0.5, 0.9]), {}, [], [0]
    for i in range(1, n):
        kids.setdefault(i - 1 if rng.random() < deep else rng.randrange(i), []).append(i)

    def walk(i, level):
        tick[0] += 1
        left = tick[0]
        for c in kids.get(i, ()):
            walk(c, level + 1)
        tick[0] += 1
        rows.append((left, tick[0], level, rng.choice(labels)))

    walk(0, 1)
    k, is_path, plain = rng.randint(1, 5), rng.random() < 0.4, rng.random() < 0.5
    below = {}
    for i in range(1, k):
        below.setdefault(i - 1 if is_path else rng.randrange(i), []).append(i)
    order, parent = [], []

    def preorder(i, up):
        me = len(order)
        order.append(i)
        parent.append(up)
        for c in below.get(i, ()):
            preorder(c, me)

    preorder(0, -1)
    edges = [(1, ANY_DEPTH) if plain else rng.choice([(1, 1), (1, ANY_DEPTH), (1, 3), (2, 2)]) for _ in order]
    children = tuple(tuple(j for j in range(k) if parent[j] == i) for i in range(k))
    shape = Shape(tuple(f"n{i}" for i in range(k)), tuple(parent), tuple(e[0] for e in edges), tuple(e[1] for e in edges), children)
    wanted = [rng.choice(labels + "X" * (rng.random() < 0.05)) for _ in range(k)]
    return shape, [elements(rows, w) for w in wanted], plain, rows


@pytest.mark.parametrize("seed", range(4))
def test_all_methods_equal_brute_force(seed):
    rng = random.Random(seed)
    for _ in range(250):
        shape, lists, plain, rows = random_case(rng)
        want = brute(shape, lists)
        size, depth = sum(map(len, lists)), max(r[2] for r in rows)
        code = lambda a, qs: tuple(lists[q].left[a[k]] for k, q in qs)
        if shape.is_path:
            qs = list(enumerate(range(len(lists))))
            for fanout in (None, 2, 3):
                c = Counters()
                got = list(path_sweep(shape, lists, c, "leaf", fanout))
                assert sorted(got) == want and got == sorted(got, key=lambda a: code(a, qs[::-1]))
                if fanout is None:
                    assert c["elements_read"] <= size and all(v <= depth for k, v in c.items() if k.startswith("peak"))
                got = list(path_sweep(shape, lists, Counters(), "root", fanout))
                assert sorted(got) == want and got == sorted(got, key=lambda a: code(a, qs))
            assert list(path_sweep(shape, lists, Counters(), "count")) == [(len(want),)]
            multi, single = Counters(), Counters()
            assert sorted(path_mpm(shape, lists, multi)) == want == sorted(path_mpm(shape, lists, single, "single"))
            if plain:
                assert single["elements_read"] >= multi["elements_read"]
        for fanout in (None, 2, 3, 16):
            c = Counters()
            solved = twig_branches(shape, lists, c, None if fanout is None else [fanout] * len(lists))
            answers = list(merge_branches(shape, solved, c))
            assert sorted(answers) == want
            for b in shape.branches:
                assert solved[b[-1]] == sorted(solved[b[-1]], key=lambda a: code(a, list(enumerate(b))))
            if plain:
                assert useless_solutions(shape, solved, answers) == 0
            if fanout is None:
                assert c["elements_read"] <= size
                assert c["branch_solutions"] <= sum(map(len, path_branches(shape, lists, Counters()).values()))
        assert sorted(twig_sweep(shape, lists, Counters(), [rng.choice([None, 2]) for _ in lists])) == want
        assert sorted(twig_by_paths(shape, lists, Counters())) == want


def test_binary_joins_and_their_orders():
    rng = random.Random(9)
    for _ in range(100):
        _, _, _, rows = random_case(rng)
        a, d = elements(rows, "A"), elements(rows, "B")
        for edge in (DESCENDANT, CHILD, Edge(1, 3)):
            shape = Shape(("a", "d"), (-1, 0), (1, edge.lo), (ANY_DEPTH, edge.hi), ((1,), ()))
            want = brute(shape, [a, d])
            desc, anc = list(stack_join(a, d, edge, Counters())), list(stack_join(a, d, edge, Counters(), "anc"))
            assert sorted(desc) == want and desc == sorted(desc, key=lambda p: (p[1], p[0]))
            assert anc == want and sorted(mpm_join(a, d, edge, Counters())) == want


def test_rescans_grow_on_nested_data():
    depth = 40
    rows = tree_of("A(" * depth + "B(" + ",".join(["C"] * 40) + ")" + ")" * depth)
    lists = [elements(rows, x) for x in "ABC"]
    s = path("A", "B", "C").shape()
    sweep, multi = Counters(), Counters()
    assert len(list(path_sweep(s, lists, sweep))) == len(list(path_mpm(s, lists, multi))) == depth * 40
    assert multi["elements_read"] > 10 * sweep["elements_read"]


def test_rescans_of_wide_lists_do_not_step():
    k = 30_000  # an A over k times B, each with one C: a single mark reads the earlier Cs again for every B
    start, s = time.monotonic(), path("A", "B", "C").shape()
    left = list(range(2, 3 * k + 2, 3))
    lists = [Elements([1], [3 * k + 2], [1]), Elements(left, [x + 2 for x in left], [2] * k), Elements([x + 1 for x in left], [x + 1 for x in left], [3] * k)]
    single = Counters()
    assert list(path_mpm(s, lists, single, "single")) == [(0, i, i) for i in range(k)]
    assert single["elements_read"] == 1 + k + k * (k + 1) // 2 + k - 1
    assert time.monotonic() - start < 20


def test_merges_are_counted_without_meeting():
    k = 20_000  # an A over k B and k C, but no D: the first two branches meet k * k times, the third never
    start, s = time.monotonic(), parse_twig("//A[.//B][.//C]//D").shape()
    solved = {1: [(0, i) for i in range(k)], 2: [(0, i) for i in range(k)], 3: [(1, 0)]}
    counters = Counters()
    assert list(merge_branches(s, solved, counters)) == [] and counters["merged_rows"] == k * k
    assert counted_merge(s, solved, Counters()) == (0, 2 * k + 1)
    solved[3] = [(0, i) for i in range(k)]
    counters = Counters()
    assert counted_merge(s, solved, counters) == (k**3, 0) and counters["merged_rows"] == k**2 + k**3
    wide = {q: [(0, i) for i in range(3 * 10**6)] for q in (1, 2, 3)}
    assert counted_merge(s, wide, Counters()) == (27 * 10**18, 0)  # more than 64 bits hold
    assert time.monotonic() - start < 60


def test_index_reads_less_than_the_input_on_selective_twigs():
    parts = ["B(" + "B," * 40 + "B)"] * 30 + ["A(B(C))"] + ["C(C,C)"] * 60
    rows = tree_of("R(" + ",".join(parts) + ")")
    lists = [elements(rows, x) for x in "ABC"]
    s = path("A", "B", "C").shape()
    plain = sum(map(len, lists))
    for fanout in (4, 16, 64):
        c = Counters()
        assert len(list(path_sweep(s, lists, c, "leaf", fanout))) == 1
        assert c["inner_slots"] + c["leaf_slots"] < plain


def test_parser():
    p = parse_twig("//book[title='XML'][.//author[fn='jane'][ln='doe']]/{1,3}chapter")
    assert p.names == ["book", "title", "XML", "author", "fn", "jane", "ln", "doe", "chapter"]
    assert p.nodes()[3].edge == DESCENDANT and p.nodes()[8].edge == Edge(1, 3) and p.nodes()[1].edge == CHILD
    assert p.branch_points() == ["book", "author"] and len(p.branches()) == 4
    assert [n.name for n in p.fold_values().nodes()] == ["book", "title", "author", "fn", "ln", "chapter"]
    assert [m for _, m in [(n, c.mode) for n, c in parse_twig("//a[not(b)][optional(.//c)]").special_branches()]] == ["negated", "optional"]
    with pytest.raises(ValueError):
        parse_twig("//a[")


def test_look_ahead_passes_lone_elements_at_once(monkeypatch):
    """A thousand Bs before, and a thousand As beside, the only A that holds a B and a C: all are read, few one by one."""
    from treematch.operators import lists as plain

    steps, advance = [], plain.ListCursor.advance
    monkeypatch.setattr(plain.ListCursor, "advance", lambda self: (steps.append(1), advance(self))[1])
    shape = parse_twig("//A[.//B]//C").shape()
    b = Elements([*range(2, 2002, 2), 5002], [*range(3, 2003, 2), 5003], [2] * 1000 + [3])
    a = Elements([*range(2002, 4002, 2), 5001], [*range(2003, 4003, 2), 5006], [2] * 1001)
    counters = Counters()
    found = twig_branches(shape, [a, b, Elements([5004], [5005], [3])], counters)
    assert found == {1: [(1000, 1000)], 2: [(1000, 0)]}
    assert counters["elements_read"] == 2003 and counters["pushed"] == 3 and len(steps) < 10


def test_heap_codes_place_once(monkeypatch):
    """Codes of parents follow from those of their children: as many calls of searchsorted as one placing makes."""
    import numpy as np
    import pyarrow as pa

    from treematch.sources import shred

    calls, search = [], np.searchsorted
    monkeypatch.setattr(shred.np, "searchsorted", lambda *x: (calls.append(1), search(*x))[1])
    for n, k in ((1, 2), (14, 3), (1000, 2), (1000, 3)):
        calls.clear()
        made = shred._heap_codes(n, k, False)(pa.array(range(n))).to_pylist()
        assert len(calls) == 1
        assert [x["parent_left"] for x in made] == [None, *(made[(i - 1) // k]["left"] for i in range(1, n))]
        assert all(x["anc"] == [] for x in made)


def arrays(lists):
    return [Elements(*(np.asarray(getattr(x, f), np.int64) for f in ("left", "right", "level"))) for x in lists]


@pytest.mark.parametrize("seed", range(4))
def test_counts_of_paths_equal_those_of_sweeps(seed):
    rng = random.Random(seed)
    for _ in range(150):
        shape, lists = random_case(rng)[:2]
        swept, counted = Counters(), Counters()
        answers, useless = counted_merge(shape, path_branches(shape, lists, swept), swept)
        assert counted_paths(shape, arrays(lists), counted) == (answers, useless) and counted == swept


def test_counts_of_paths_pass_64_bits():
    n = 3_000
    rows = [(i, 2 * n - i, i + 1, "A") for i in range(n)]
    shape = parse_twig("//A[.//A//A//A//A//A//A//A][.//A//A//A//A//A//A]//A//A").shape()
    lists = arrays([elements(rows, "A")] * len(shape.names))
    ways = lambda k: [math.comb(n - 1 - i, k) for i in range(n)]
    want = sum(a * b * c for a, b, c in zip(ways(7), ways(6), ways(2)))
    assert want > 1 << 128 and counted_paths(shape, lists, Counters())[0] == want


def test_paths_are_counted_without_sweeps(monkeypatch):
    """Statistics and counts by paths run no sweep a branch and make no solution."""
    from treematch.operators import run, sweeps

    shape = parse_twig("//A[.//B]//C").shape()
    rows = tree_of("A(B,C,A(C))")
    left, right, level, mask = np.array([(*r[:3], 1 << "ABC".index(r[3])) for r in sorted(rows)], np.int64).T
    batch = pa.RecordBatch.from_arrays([pa.array(x) for x in (left * 0, left, right, level, mask, left)], ["doc_id", "left", "right", "level", "qmask", "ref"])
    want = run._kernel(shape, "twig_by_paths", "tuples", {}, 1, False)[0]([batch])
    want = sum(b.num_rows for b in want)
    monkeypatch.delattr(sweeps, "path_branches")
    for output in ("count", "stats"):
        (got,) = run._kernel(shape, "twig_by_paths", output, {}, 1, False)[0]([batch])
        got = got.to_pylist()
        assert want == 2 and (got[0]["n"] if output == "count" else {r["counter"]: r["value"] for r in got}["answers"]) == want


def test_heap_codes_place_shared_ancestors_once(monkeypatch):
    from treematch.sources import shred

    placed, clip = [], np.clip
    monkeypatch.setattr(shred.np, "clip", lambda x, *a: (placed.append(np.size(x)), clip(x, *a))[1])
    shred._heap_codes(1 << 16, 2, False)(pa.array(range(1 << 15, (1 << 15) + 10_000)))
    assert sum(placed) < 5 * 10_000  # at one size a level and node these were 15 times as many
