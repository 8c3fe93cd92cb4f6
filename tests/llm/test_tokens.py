"""The token encoder's work for each text."""

from domrank.llm.tokens import SegmentEncoder, public_path


def test_a_mark_after_a_word_is_tokenized_once():
    enc = SegmentEncoder(public_path("word_bpe_49k.json"), False, 2)
    text = "one two, three. four, five."
    want, asked, model = enc.whole(text), [], enc.model

    class Counted:
        def tokenize(self, piece):
            asked.append(piece)
            return model.tokenize(piece)

    enc.model = Counted()
    assert enc.encode_batch([text]) == [want]
    assert not {",", "."} & set(asked)


def test_a_pre_token_of_several_segments_goes_to_the_model_once():
    for name, keeps in (("word_bpe_49k.json", False), ("byte_bpe_50k.json", True)):
        enc = SegmentEncoder(public_path(name), keeps, 2)
        asked, piece = [], enc.piece

        def counted(text, glue=""):
            asked.append(glue + text)
            return piece(text, glue)

        enc.piece = enc.inner.encode = counted
        text = "an it.\nZorpel an.\nZorpel"
        want = enc.whole(text)
        assert enc.encode_batch([text]) == [want]
        assert asked.count("Zorpel" if keeps else "zorpel") == 1
