import pytest
from pyspark.sql import functions as F

from ordtree.operators import encode, structural
from ordtree.plans.translate import Options, Translator, UnsupportedMode, translate
from ordtree.plans.views import view
from tests.helpers import M1, M2, make_store, rows_of, selected, walked

TWO = rows_of(M1, 0) + rows_of(M1, 1)  # axes never cross documents
PATHS = [
    "/a", "/a/b", "/a/*", "//*", "//g", "/a/b[2]", "/a/*[2]", "/a/b[last()]", "//b/*[1]", "/a/b[1 TO 2]", "//d/following::*", "//f/preceding::*", "//e/following::*",
    "/a/b/following-sibling::*", "/a/c/preceding-sibling::*", "//g/ancestor::*", "//g/ancestor-or-self::*", "//g/..", "//d/following::*[1]", "//f/preceding::*[1]", "//g/ancestor::*[1]",
    "//d/following::*[2 TO 3]", "//f/preceding::*[2]", "/a/*/following-sibling::*[1]", "/a/b BEFORE /a/c", "/a/b AFTER /a/c", "//*[g]", "//*[not(*)]", "//b[e/g = 'x4']", "/a/b[e and d]", "/a/b[f or d]",
    "/a/b[2] | /a/c", "//e/descendant-or-self::*", "/a/b/descendant::*[2]", "/a/b[position() > 1]", "//b[contains(e/g, 'x')]", "/a/b[1]/e/following::f", "//*/self::c", "/a/*[2][1]", "//d/following-sibling::e/g",
]


@pytest.fixture(scope="module")
def m1(spark):
    return make_store(spark, "m1", TWO)


@pytest.mark.parametrize("encoding", encode.ENCODINGS)
@pytest.mark.parametrize("shred", ["edge", "inline"])
def test_every_path_against_the_walker(m1, shred, encoding):
    v = view(m1, shred, encoding)
    for path in PATHS if shred == "edge" else PATHS[encode.ENCODINGS.index(encoding) :: 3]:
        assert selected(translate(path, v)) == walked(TWO, path), path


@pytest.mark.parametrize("encoding", ["global", "dewey"])
def test_rewrites_change_nothing(m1, encoding):
    v = view(m1, "edge", encoding)
    for path in PATHS[::3]:
        assert selected(translate(path, v, options=Options(fold=False, set_form=False))) == walked(TWO, path), path


GLOBAL_AXES = ["//d/following::*", "//f/preceding::*", "//g/ancestor::*", "//e/descendant-or-self::*", "/a/b BEFORE /a/c", "//e/following::*"]


@pytest.mark.parametrize("how", ["unroll", "recursive", "double"])
def test_closures_agree_with_fixed_joins(m1, how):
    for shred in ("edge", "inline"):
        v = view(m1, shred, "local")
        for path in GLOBAL_AXES if how == "unroll" else GLOBAL_AXES[:2]:
            assert selected(translate(path, v, options=Options(closure=how))) == walked(TWO, path), (shred, path)


def test_ranges_change_nothing(m1, monkeypatch):
    """Sweeps in ranges of two positions, as documents larger than a task take."""
    monkeypatch.setattr(structural, "WIDTH", 2)
    for shred in ("edge", "inline"):
        v = view(m1, shred, "global")
        for path in ("//b/descendant::*", "//g/ancestor::*", "//e/descendant-or-self::*", "//g/ancestor-or-self::*", "//d/following::*[1]"):
            assert selected(translate(path, v, options=Options(task_rows=1))) == walked(TWO, path), (shred, path)


# A record with attributes that move, text between elements, a leaf behind repeated ones, and forty fields.
MIXED = [
    (0, [1], "elem", "/r", ""), (0, [1, 1], "attr", "/r/@id", "i0"),
    *[row for k in range(2, 5) for row in [
        (0, [1, k], "elem", "/r/x", ""), (0, [1, k, 1], "attr", "/r/x/@a", f"a{k}"), *([(0, [1, k, 2], "attr", "/r/x/@b", f"b{k}")] if k % 2 else []),
        (0, [1, k, 3], "text", "/r/x/text()", f"t{k}"), (0, [1, k, 4], "elem", "/r/x/y", f"y{k}"), (0, [1, k, 5], "text", "/r/x/text()", f"u{k}"),
    ]],
    (0, [1, 5], "elem", "/r/w", ""), *[(0, [1, 5, k], "elem", f"/r/w/c{k}", f"v{k}") for k in range(1, 41)], (0, [1, 6], "elem", "/r/z", "end"),
]
MIXED_PATHS = ["/r/@id", "/r/x/@a", "//x/@b", "/r/x[@a = 'a3']", "/r/x[@b]", "/r/x/text()", "/r/x/y", "/r/z", "/r/w/c35", "/r/w/c38/following-sibling::*", "/r/w/c2/preceding::y", "/r/x[2]/following::*", "/r/x/node()", "/r/w/*[40]", "//y/following-sibling::node()", "/r/x[y = 'y4']/preceding-sibling::x[1]", "/r/w/c40/..", "/r/x[*[1]]", "/r[x[2]/@b]", "/r/x[following-sibling::*[2]]"]


@pytest.mark.parametrize("encoding", encode.ENCODINGS)
def test_attributes_texts_and_wide_records(spark, encoding):
    s = make_store(spark, "mixed", MIXED)
    schema = view(s, "inline", encoding).schema
    assert {"/r/@id", "/r/x/@a", "/r/w/c35"} <= set(schema.inlined) and {"/r/z", "/r/x/text()", "/r/x/y"} <= set(schema.relations)
    for shred in ("edge", "inline"):
        v = view(s, shred, encoding)
        # Each encoding takes every third path; rebuilds read all of the tree under each.
        for path in MIXED_PATHS[encode.ENCODINGS.index(encoding) :: 3]:
            want = walked(MIXED, path)
            assert want and selected(translate(path, v)) == want, (shred, path)
        rows = translate("/r", v, "reconstruct").orderBy("ord").collect()
        assert [r.vec for r in rows] == [".".join(map(str, r[1])) for r in sorted(MIXED, key=lambda r: r[1])], shred


def test_recursive_schemas_fall_back_to_recursion(spark):
    s = make_store(spark, "m2r", rows_of(M2))
    v = view(s, "inline", "local")
    assert v.recursive and Translator(v).closure == "recursive" and Translator(view(s, "edge", "local")).closure == "fixed"
    for path in ("//l/ancestor::*", "//s/descendant::*", "/s/s/following::*"):
        assert selected(translate(path, v)) == walked(rows_of(M2), path), path


def test_local_order_over_a_schema_joins_ancestor_relations_only(spark):
    """Speeches behind the second act: a vector takes one join for each level whose rank isn't constant, and no recursion."""
    from ordtree.measures import plan_profile, plan_text
    from ordtree.store import store

    v = view(store(spark, "/root/testdata/sf0.001", "stage"), "inline", "local")
    df = Translator(v).frame(Translator(v).select("/play/act[2]/following::speech"))
    profile = plan_profile(df)
    assert profile["joins"] <= 4 and profile["python"] == 0 and "UnionLoop" not in plan_text(df)


def test_schema_says_what_an_axis_can_reach(spark):
    from ordtree.store import store

    schema = view(store(spark, "/root/testdata/sf0.001", "stage"), "inline", "global").schema
    assert schema.reachable("/play/act", "child") == ["/play/act", "/play/act/scene"] and schema.reachable("/play/act/scene", "ancestor") == ["/play", "/play/act", "/play/act/scene"]
    assert schema.inlined == ["/play/act/scene/speech/speaker", "/play/act/scene/title", "/play/act/title", "/play/title"]


def test_large_documents_take_other_strategies(spark):
    from ordtree.store import store

    v = view(store(spark, "/root/testdata/sf0.001", "stage"), "edge", "global")
    choose = lambda path, **o: Translator(v, Options(**o)).choose(Translator(v).select(path))
    assert choose("/play/act/scene") == "sweep" and choose("/play/act/scene", task_rows=100) == "two_level"
    assert choose("//act | //scene") == "doc" and choose("//act | //scene", task_rows=100) == "dyadic"


@pytest.mark.parametrize("shred", ["edge", "inline"])
def test_statements_give_the_same_nodes_in_order(m1, shred):
    from ordtree.plans.paths import PathError
    from ordtree.plans.sqltext import statement, to_sql

    for encoding in encode.ENCODINGS:
        v = view(m1, shred, encoding)
        for path in ("/a/b[e/g = 'x4']", "/a/b BEFORE /a/c", "//g/ancestor::*", "/a/b[2] | /a/c", "/a/c/preceding-sibling::*[1]", "//b[not(f)]"):
            got = v.canonical(statement(path, v)).select("doc", "vec")
            assert selected(got) == walked(TWO, path), (encoding, path)
        # Kept in one partition, an ordered statement's rows stand in document order.
        rows = v.canonical(statement("//d/following::*", v, "ordered").withColumn("at", F.monotonically_increasing_id())).orderBy("at").collect()
        assert [(r.doc, r.vec) for r in rows] == walked(TWO, "//d/following::*"), encoding
        with pytest.raises(PathError):
            to_sql("/a/b/text()", v)


def test_worked_positions(m1):
    assert [r.pre for r in m1.raw.where("doc = 0").orderBy("pre").collect()] == list(range(1, 9))
    got = {r.pre: (r.last_pre, r.parent_pre, r.sib, r.same_sib) for r in m1.raw.where("doc = 0").collect()}
    assert got == {1: (8, 0, 1, 1), 2: (5, 1, 1, 1), 3: (3, 2, 1, 1), 4: (5, 2, 2, 1), 5: (5, 4, 1, 1), 6: (6, 1, 2, 1), 7: (8, 1, 3, 2), 8: (8, 7, 1, 1)}


def test_nested_rebuild_is_not_interleaved(spark):
    rows = rows_of(M2)
    s = make_store(spark, "m2", rows)
    for encoding in encode.ENCODINGS:
        got = translate("//s", view(s, "edge", encoding), "reconstruct").orderBy("ord").collect()
        assert [(r.ctx_vec, r.vec) for r in got] == [("1", "1"), ("1", "1.1"), ("1", "1.1.1"), ("1", "1.2"), ("1.1", "1.1"), ("1.1", "1.1.1")], encoding


def test_containment_strategies_agree(spark):
    s = make_store(spark, "m2c", rows_of(M2) + rows_of(M1, 1))
    want = None
    for encoding, hows in {"global": ["theta", "doc", "stack", "dyadic"], "dewey": ["theta", "doc", "stack", "prefix"]}.items():
        v = view(s, "edge", encoding)
        t = Translator(v)
        for how in hows:
            df = t.contained(t.select("//s | //b"), how)
            got = sorted((r.doc, r.c, r.vec) for r in v.canonical(v.canonical(df), "cid", "c").select("doc", "c", "vec").collect())
            want = want or got
            assert got == want, (encoding, how)


def test_two_level_sweep_over_small_ranges(spark):
    s = make_store(spark, "m1t", rows_of(M1))
    t = Translator(view(s, "edge", "global"))
    ctx = t.select("/a/b")
    nodes, own = t.view.nodes(t.subtree_keys(ctx.keys)), t.frame(ctx)
    want = sorted((r.cid, r.id) for r in structural.contain_by_doc(nodes, own).collect())
    for width in (1, 2, 3):
        assert sorted((r.cid, r.id) for r in structural.contain_sweep_two_level(nodes, own, width).collect()) == want


def test_no_duplicates_from_several_contexts(m1):
    assert len(selected(translate("/a/*/following-sibling::*", view(m1, "edge", "global")))) == len(walked(TWO, "/a/*/following-sibling::*"))


def test_unordered_rebuild_is_refused(m1):
    with pytest.raises(UnsupportedMode):
        translate("/a", view(m1, "edge", "global"), "unordered-reconstruct")


def test_plan_of_an_unordered_path_is_one_filter(m1):
    from ordtree.measures import plan_profile

    df = Translator(view(m1, "edge", "global")).frame(Translator(view(m1, "edge", "global")).select("/a/b/e"))
    profile = plan_profile(df)
    assert profile["joins"] == 0 and profile["exchanges"] == 0 and profile["python"] == 0


def test_positions_by_rank_limit_groups_early(m1):
    from ordtree.measures import plan_text

    t = Translator(view(m1, "edge", "global"), Options(position="rank"))
    assert "WindowGroupLimit" in plan_text(t.frame(t.select("/a/b[2]")))


def test_set_forms_have_no_nested_loop(m1):
    from ordtree.measures import plan_profile

    for encoding in encode.ENCODINGS:
        t = Translator(view(m1, "edge", encoding))
        assert plan_profile(t.frame(t.select("//d/following::*")))["nested_loops"] == 0


def test_folded_text(m1):
    got = translate("//g/text()", view(m1, "edge", "dewey")).collect()
    assert sorted((r.doc, r.val) for r in got) == [(0, "x4"), (1, "x4")]


def test_wide_parent(spark):
    rows = [(0, [1], "elem", "/p", "")] + [(0, [1, i], "elem", "/p/c", str(i)) for i in range(1, 2101)]
    s = make_store(spark, "wide", rows)
    got = translate("/p/c[2047 TO 2049]", view(s, "edge", "dewey"), "ordered").orderBy("ord").collect()
    assert [r.val for r in got] == ["2047", "2048", "2049"]
    assert s.edge("dewey").agg(F.max(F.length("dkey"))).first()[0] == 4
