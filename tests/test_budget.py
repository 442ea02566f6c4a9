import itertools
import random
import time

from worldjoin.operators import kbest
from worldjoin.operators.kbest import Literal, Part, Search, run
from worldjoin.plans.resolve import ResolutionQuery, clients


def filler(n):
    return [Literal(f"F{i}", f"G{i}", 0.99, True) for i in range(n)]


def triangles(n):
    """Independent contradictions: both cores absorb the area, yet stay apart."""
    out = []
    for i in range(n):
        a, b, o, p = f"A{i}", f"B{i}", f"O{i}", 0.6 + 0.01 * i
        out.append([Literal(a, o, p, True), Literal(b, o, p + 0.005, True), Literal(a, b, p + 0.01, False, False)])
    return out


def part_of(literals):
    return Part(sorted(literals, key=lambda x: x.cost))


def test_a_part_of_98_literals_gets_its_five_best_worlds():
    apart = [*triangles(6), *([x] for x in filler(80))]
    best = [0.0]
    for one in apart:
        scores = [s for s, _ in run(part_of(one), Search(5, "exhaustive"))[0]]
        best = sorted((x + y for x, y in itertools.product(best, scores)), reverse=True)[:5]
    found, exact = run(part_of([x for one in apart for x in one]))
    assert kbest.BUDGET == 50_000 and exact
    assert [round(s, 6) for s, _ in found] == [round(s, 6) for s in best]


def test_budget_ends_a_search_that_reaches_no_leaf():
    effort = kbest.Effort()
    found, exact = run(part_of([x for one in triangles(30) for x in one]), Search(budget=2_000), effort)
    assert not exact and effort.popped == 2_000 and len(found) == 1


def detour():
    """Two cores that stay apart at .7, or are together over two areas at .65: greedy keeps the dearest and flips two."""
    return [Literal("A", "B", 0.7, False, False), *(Literal(c, o, 0.65, True) for c in "AB" for o in ("O1", "O2"))]


def test_a_large_part_keeps_the_assignments_it_reached():
    part = part_of(detour() + filler(245))
    for how, whole in ((Search(), True), (Search(budget=262), False)):
        found, exact = run(part, how)
        assert exact == whole and len(found) >= 1 + 4 * whole
        assert any(set("AB") <= set(s) for s in found[0][1])


def test_the_world_of_a_spent_budget_is_valid():
    part = part_of([Literal("A", "B", 0.9, True, False), Literal("A", "O", 0.7, False), Literal("B", "O", 0.6, False), *filler(3)])
    for mode in ("none_alone", "any2", "all"):
        found, exact = run(part, Search(validity=mode, budget=1))
        assert not exact and [part.valid(sets, mode) for _, sets in found] == [True]


def test_answers_say_whether_their_part_was_searched_whole(spark, sf):
    q = ResolutionQuery(clients(spark, sf)).select("set_id", "prob")
    assert {r.exact for r in q.plan().collect()} == {True}
    cut = q.using(search=Search(budget=1)).plan()
    searched = kbest.search(q.rd.literals, Search(budget=1)).select("set_id").distinct()
    assert cut.columns == ["set_id", "prob", "exact"] and searched.count() > 0
    assert cut.where("NOT exact").select("set_id").exceptAll(searched).count() == 0 == searched.exceptAll(cut.where("NOT exact").select("set_id")).count()


def test_a_very_large_part_falls_back_in_time():
    """Thousands of groups in one part: the fallback prices each joining once, and leaves no area stranded."""
    rng = random.Random(6)
    cores, lits = [f"C:{i}" for i in range(3000)], []
    for a in range(3000):
        lits += [kbest.Literal(c, f"O:{a}", rng.uniform(0.5, 0.99), rng.random() < 0.5, True) for c in rng.sample(cores, 3)]
    lits += [kbest.Literal(*sorted(rng.sample(cores, 2)), rng.uniform(0.5, 0.99), rng.random() < 0.3, False) for _ in range(3000)]
    part = kbest.Part(sorted(lits, key=lambda x: x.cost))
    began = time.time()
    flips = kbest.repaired(part, kbest.greedy(part), "none_alone")
    assert time.time() - began < 10
    sets = part.decode(flips)
    assert part.consistent(flips, sets) and part.valid(sets)
