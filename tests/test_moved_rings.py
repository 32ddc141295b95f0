from routegrid import catalogue
from routegrid.sources import tables

SF = "/root/testdata/sf0.001"


def test_moved_rings_are_those_of_their_own_set(spark):
    rings = tables.obstacles(spark, SF, "O3")
    for name in ("O4", "O4e"):
        own, far = tables.obstacles(spark, SF, name), tables.moved(spark, SF, rings, name)
        rows = lambda df: sorted(tuple(r) for r in df.collect())
        assert own.schema.names == far.schema.names and rows(own) == rows(far) and rings.count() == own.count() > 0


def test_a_matrix_works_the_rings_out_once(spark, monkeypatch):
    asked, real = [], tables.obstacles
    monkeypatch.setattr(tables, "obstacles", lambda s, d, name: asked.append(name) or real(s, d, name))
    catalogue.matrix(spark, SF, 60)
    assert sorted(asked) == ["O1", "O2", "O3"]
