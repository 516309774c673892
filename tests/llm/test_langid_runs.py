from reuse_graph.llm import langid


def test_long_runs_are_learned_and_scored_whole(spark):
    rows = [(i, t * 40, l) for i, (t, l) in enumerate([("กขคง", "th"), ("กขคจ", "th"), ("漢字語文", "zh"), ("漢字語本", "zh")])]
    model = langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    assert model.langs == ["th", "zh"] and all(len(w) <= langid.LONGEST for w in model.words)
    guess = model.predictor()
    assert guess("กขคง" * 30)[0] == "th" and guess("漢字語文")[0] == "zh"
    # The first 64 letters say one language, the rest of the same run the other.
    assert guess("กขคง" * 16 + "漢字語文" * 60)[0] == "zh" and guess("漢字語文" * 16 + "กขคง" * 60)[0] == "th"
