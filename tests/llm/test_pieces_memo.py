from sketchsim.llm.pieces import PieceModel, default_model


def test_pair_outcomes_outlive_a_task():
    with open(default_model(), "rb") as f:
        model = PieceModel(f.read())
    first = model.encode("remembered pairs, unremembered chunks")
    pairs = dict(model.pairs)
    model.forget()
    assert not model.memo and pairs and model.pairs == pairs
    assert model.encode("remembered pairs, unremembered chunks") == first
