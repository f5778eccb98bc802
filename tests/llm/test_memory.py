"""What operators leave in a Python worker that several stages share."""


def test_a_stage_empties_the_memos_of_those_before_it():
    from lexiflow.llm import lang_id, near_dup, pieces

    near_dup._known.clear()
    lang_id._scorers["model"] = object()
    near_dup.word_hashes([b"one", b"two"])
    assert not lang_id._scorers and len(near_dup._known) == 2
    pieces._encoders.clear()
    found = pieces.encoder(pieces.vocabulary("byte_bpe_50k.json"), "byte")
    assert not near_dup._known and pieces.encoder(pieces.vocabulary("byte_bpe_50k.json"), "byte") is found
    assert near_dup.word_hashes([b"one"])[0] == near_dup._hash_word(b"one")
