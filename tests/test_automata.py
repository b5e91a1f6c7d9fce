from hypothesis import given, settings
from hypothesis import strategies as st

from path_by_example.operators.automaton import Automaton, accept_all, accepts, prefix_automaton
from path_by_example.operators.choose_tail import best_length_of_fold
from path_by_example.operators.mml import infer_mml, infer_mml_swept
from path_by_example.operators.regex import automaton_to_regex, parse_regex, regex_to_automaton
from path_by_example.operators.tails import infer_automaton, infer_small, tails, tails_tree

TWO = [("A", "B"), ("A", "A", "B")]
word = st.lists(st.sampled_from("ABC"), max_size=5).map(tuple)
sample = st.lists(word, min_size=1, max_size=6)


def by_definition(words, ell):
    whole = set(words)
    starts = {w[:k] for w in whole for k in range(len(w) + 1)}
    return {p: frozenset(w[len(p) :] for w in whole if w[: len(p)] == p and len(w) - len(p) <= ell) for p in starts}


def test_two_words():
    one, two = infer_small(TWO, 1), infer_small(TWO, 2)
    assert (one.n_states, len(one.arcs)) == (3, 3)
    assert one.equivalent(regex_to_automaton(parse_regex("A+ B")))
    assert two.n_states == 4 and two.equivalent(prefix_automaton(TWO))
    assert infer_small(TWO, 0).equivalent(regex_to_automaton(parse_regex("A* B")))
    assert str(automaton_to_regex(one)) == "A+ B"


def test_inner_words():
    words = [("A", "B"), ("A", "A", "B"), ("B",), ("A", "B", "A", "B")]
    found = tails_tree(words, 1)
    assert found[("A", "B")] == {()} and found[()] == {("B",)} == found[("A", "B", "A")]


@given(sample, st.integers(0, 5))
@settings(max_examples=80, deadline=None)
def test_tree_is_definition(words, ell):
    assert tails_tree(words, ell) == by_definition(words, ell)


@given(sample, st.integers(1, 4))
@settings(max_examples=60, deadline=None)
def test_language_shrinks_and_ends_exact(words, ell):
    now, longer = infer_small(words, ell), infer_small(words, ell + 1)
    assert longer.is_subset(now)
    assert all(now.accepts(w) for w in words)
    most = max(map(len, words))
    assert infer_small(words, max(1, most)).equivalent(prefix_automaton(words))


@given(sample, word)
@settings(max_examples=60, deadline=None)
def test_forms_agree(words, probe):
    m = infer_small(words, 1)
    want = m.accepts(probe)
    assert m.determinized().accepts(probe) == want == m.minimized().accepts(probe) == m.trimmed().accepts(probe)
    assert regex_to_automaton(automaton_to_regex(m)).accepts(probe) == want
    assert regex_to_automaton(parse_regex(str(automaton_to_regex(m)))).accepts(probe) == want
    assert Automaton.from_json(m.to_json()) == m


@given(sample, sample, st.sampled_from([0.3, 0.8, 1.0]))
@settings(max_examples=40, deadline=None)
def test_bisection_is_scan(train, held, omega):
    tried = []
    assert best_length_of_fold(train, set(held), omega, "binary", tried.append) == best_length_of_fold(train, set(held), omega, "scan")
    assert len(tried) <= max(map(len, train)).bit_length() + 1


def test_regex_syntax():
    m = regex_to_automaton(parse_regex('a (b | "c d")* e?'))
    assert m.accepts(["a"]) and m.accepts(["a", "c d", "b", "e"]) and not m.accepts(["b"])
    assert not regex_to_automaton(parse_regex("!")).accepts([]) and regex_to_automaton(parse_regex("()")).accepts([])
    assert accept_all("ab").accepts("abba") and "doublecircle" in m.dot()


def test_learner_by_message_length():
    for m in (infer_mml(TWO), infer_mml_swept(TWO)):
        assert all(m.accepts(w) for w in TWO)
    assert infer_mml([("A",) * n + ("B",) for n in range(1, 7)]).n_states < prefix_automaton([("A",) * n + ("B",) for n in range(1, 7)]).n_states


def test_frames_agree_with_driver(spark):
    words = [("A", "B"), ("A", "A", "B"), ("B",), ("A", "B", "A", "B"), ()]
    df = spark.createDataFrame([(list(w),) for w in words], "word array<string>")
    for ell in (0, 1, 2):
        got = {tuple(r.prefix): frozenset(map(tuple, r.tails)) for r in tails(df, ell).collect()}
        assert got == by_definition(words, ell)
        assert infer_automaton(df, ell).equivalent(infer_small(words, ell))
    m = infer_small(TWO, 1)
    probes = spark.createDataFrame([(list(w),) for w in [*words, ("C",), ("A", "C")]], "word array<string>")
    for how in ("fold", "join"):
        assert {tuple(r.word): r.accepted for r in accepts(m, probes, how).collect()} == {tuple(w): m.accepts(w) for w in [*words, ("C",), ("A", "C")]}
