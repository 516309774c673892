from reuse_graph.catalog import experiments as X
from reuse_graph.operators import metrics as Q
from reuse_graph.plans import network as N
from reuse_graph.sources import corpus as K

SF = "/root/testdata/sf0.01"


def test_a_slice_by_itself_is_what_it_is_among_all(spark):
    """The network that null_move_small draws from: no other slice is searched, and its edges and draws are the same."""
    X._HELD.clear()
    found = X.null_move_small(spark, SF)
    (held,) = [e[0] for e in X._HELD.values()]
    assert held.corpus.count() == K.table(spark, SF, "documents").count() / X.BATCHES
    everything = N.sliced_networks(X._nets(spark, SF)).filter("slice = 1").select("slice", "src", "dst")
    drawn = Q.null_models(everything, X.SMALL_REPEATS, "move", hashed=True).select("replicate", "src", "dst")
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, drawn.collect())) and found.count() == 100
    assert X._nets(spark, SF, only=1) is X._nets(spark, SF)  # all are at hand now
