from rulestep.functions import sql
from rulestep.model import Thresholds
from rulestep.operators import summary
from rulestep.operators.batch import LevelwiseMiner
from rulestep.operators.storage import held
from rulestep.plans.evidence import EvidenceCounter
from rulestep.queries import GEO
from rulestep.sources import catalog as cat
from rulestep.sources import shards

SF = "/root/testdata/sf0.001"


def test_table_functions_agree_with_plans(spark):
    sql.register(spark)
    pool = GEO.pool_mask(1)
    for x, k in ((0, 3), (1, 2), (1 | 32, 2), (1 | 8 | 128, 3)):
        got = {r.x for r in spark.sql(f"SELECT x FROM neighbours({x}, {k}, {pool})").collect()}
        a = spark.createDataFrame([(1, bin(x).count("1"), x, k)], "rhs int, level int, x bigint, k int")
        assert got == {r.x for r in summary.neighbours(a, GEO).collect()}
    assert {r.x for r in spark.sql(f"SELECT x FROM expand_node(1, {0b1011})").collect()} == {0b11, 0b1001}


def test_views_of_a_state(spark):
    space = GEO.only(1)
    st = LevelwiseMiner(spark, space, EvidenceCounter.build(cat.view(spark, SF, "geo"), space)).run(Thresholds(23, 750_000))
    sql.register(spark, st, held(summary.build_anchors(st.nodes, st.thresholds, 2, width=12)))
    assert spark.sql("SELECT count(*) FROM rules").first()[0] == 6
    assert spark.sql("SELECT sum(n) FROM anchors").first()[0] + spark.sql("SELECT count(*) FROM frontier").first()[0] <= st.nodes.count()
    assert spark.sql("SELECT sum(pairs) FROM evidence").first()[0] == 22350


def test_user_predicate_twins(spark):
    df = spark.createDataFrame([("abc", "b"), ("abc", "x"), (None, "a"), ("a", None)], "t string, p string")
    assert [r[0] for r in df.select(sql.contains_passage("t", "p")).collect()] == [r[0] for r in df.select(sql.contains_column(df.t, df.p)).collect()] == [True, False, False, False]


def test_position_lists_on_disk(spark, tmp_path):
    rel = cat.view(spark, SF, "geo")
    shards.write_position_lists(rel, "row_id", ["nation", "seg"], str(tmp_path / "lists"))
    nation = rel.first().nation
    got = {r.row for r in shards.rows_with(spark, str(tmp_path / "lists"), {"nation": str(nation), "seg": "BUILDING"}).collect()}
    assert got == {r.row_id for r in rel.where(f"nation = {nation} and seg = 'BUILDING'").collect()}
