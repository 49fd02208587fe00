"""Quotes of a part of a message: a paragraph of lines, neighbouring paragraphs, a sentence, other line breaks."""

import pytest

from sigmatch.llm import quoting

SAID = "Hello all.\n\nThe boat leaves at nine,\nso be there early. Bring a coat.\n\nLunch is on board\nand free\n\nSee you"


@pytest.mark.parametrize(
    "quote, turn",
    [
        ("> The boat leaves at nine,\n> so be there early. Bring a coat.", 0),
        ("> The boat leaves at nine,\n> so be there early. Bring a coat.\n>\n> Lunch is on board\n> and free", 0),
        ("> Bring a coat.", 0),
        ("> so be there early.", 0),
        ("> The boat leaves at nine, so be\n> there early.", 0),
        ("> Lunch is on board and free", 0),
        ("> Hello all.\n> Bring a coat.", 1),
        ("> Never said.", 1),
    ],
)
def test_parts_are_linked(spark, quote, turn):
    rows = [(1, 0, "user", SAID), (1, 1, "assistant", "Another message."), (1, 2, "user", quote + "\nFine.")]
    got = {r.turn: r for r in quoting.link(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert (got[2].reply_to, got[2].n_linked, got[2].content) == (turn, 1 - turn, "Fine.")
