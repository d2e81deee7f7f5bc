import pytest

from stopseq.lang import ParseError, parse, show
from stopseq.plans.automaton import build
from stopseq.plans.compile import bind
from stopseq.sources.tables import place17_catalog


@pytest.mark.parametrize("text", ["[]", "[a='x']", "[a='it''s' & b=@v]", "[a=@x].([b='1']|[c='2'])*.[a=@x]", "[f(a,'l','D')=@z]+", "([a='1']|[b='2']).[c='3']?"])
def test_round_trip(text):
    assert parse(show(parse(text))) == parse(text)


@pytest.mark.parametrize("text, hint", [("[a='1'][b='2']", "dot"), ("[a='1", "unterminated"), ("[a=]", "expected"), ("", "empty"), ("[a='1'", "found"), ("([a='1']", "expected")])
def test_errors(text, hint):
    with pytest.raises(ParseError, match=hint):
        parse(text)


@pytest.mark.parametrize("text", ["[nothing='1']", "[nofn(tier)='1']", "[rollup(ts_date,'era','Time')='1']"])
def test_unknown_names(spark, text):
    with pytest.raises(KeyError):
        bind(text, place17_catalog())


def test_kinds(spark):
    b = bind("[tier=@x & rollup(ts_time,'range','Time')=@z & ts_date='2024-01-10' & topic='north']", place17_catalog())
    assert [k for _, k in b.kinds()] == ["cat_var", "temporal", "temporal", "cat_const"]


def word(auto, text):
    names = {a.parts[0].right.text: i for i, a in enumerate(auto.atoms)}
    return auto.accepts([{names[c]} for c in text])


def test_relaxations():
    letters = lambda s: ".".join(f"[id='{c}']" for c in s)
    a = build(parse(f"{letters('pqqs')}|{letters('prpqs')}"))
    assert word(a, "pqqs") and word(a, "prpqs") and not word(a, "rpq")
    legal, wrt, prefix = a.relax("legal"), a.relax("wrt"), a.relax("prefix")
    assert word(legal, "rpq") and not word(legal, "rqs")
    assert word(wrt, "pqs") and not word(wrt, "rpq") and word(prefix, "prp") and not word(prefix, "rp")
    assert a.lengths() == (4, 5) and build(parse("[a='1']+.[b='2']")).lengths() == (2, None)
    assert build(parse("[a='1']*")).lengths()[0] == 0 and a.paths(4) == 1


def test_loops_and_options():
    a = build(parse("[id='a'].([id='b'].[id='c'])*.[id='d']?"))
    assert all(word(a, w) for w in ("a", "ad", "abc", "abcbcd")) and not any(word(a, w) for w in ("ab", "d", "abd"))
