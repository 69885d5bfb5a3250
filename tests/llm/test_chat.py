import pandas as pd
import pyarrow as pa
import pytest

from prefroute.llm import chat

from .helpers import oracle

ROWS = [
    (1, 0, "system", "Be kind."), (1, 1, "Ann", "Hello\nall"), (1, 2, "Bob", "Hi é\U0001f600"), (1, 3, "Cy", None), (1, 4, "Ann", ""), (1, 4, "Ann", "tie"), (1, 4, "Ann", "tie"),
    (2, 0, "system", "alone"), (None, 0, "user", "x"), (None, None, "assistant", "late"), (3, None, None, None), (3, 1, "user", "q"),
]


def frame(spark, rows):
    return spark.createDataFrame([(*r, 1, "z") for r in rows], "conv_id bigint, turn bigint, role string, text string, part int, speaker string")


@pytest.fixture(scope="module")
def long_rows():
    return ROWS + [(9, t, ["Ann", "Bob", "Cy"][t % 3], f"t{t} " * (t % 4)) for t in range(300)]


def test_equals_sql(spark, long_rows):
    got = chat.digest(frame(spark, long_rows)).toPandas()
    table = pa.Table.from_pydict({c: [r[i] for r in long_rows] for i, c in enumerate(("conv_id", "turn", "role", "text"))}, schema=pa.schema([("conv_id", pa.int64()), ("turn", pa.int64()), ("role", pa.string()), ("text", pa.string())]))
    want = oracle(chat.ORACLE, conversations=table).df()
    key = ["conv_id", "speaker", "part"]
    a, b = (x[sorted(x.columns)].sort_values(key, na_position="first").reset_index(drop=True) for x in (got, want))
    pd.testing.assert_frame_equal(a, b, check_dtype=False)


def test_masks_cover_what_the_speaker_says(spark, long_rows):
    rows = chat.rotate(frame(spark, long_rows)).collect()
    ann = next(r for r in rows if r.conv_id == 1 and r.speaker == "Ann")
    assert [ann.rendered[m.start : m.end] for m in ann.mask] == ["Hello\nall", "", "tie"] and "Bob: Hi é" in ann.rendered and ann.n_users == 2
    assert not [r for r in rows if r.conv_id == 2] and {r.speaker for r in rows if r.conv_id == 3} == {"unknown", "user"}
    assert sorted(r.n_messages for r in rows if r.conv_id == 9 and r.speaker == "Bob") == [44, 64, 64, 64, 64]
    assert chat.rotate(frame(spark, long_rows).limit(0)).count() == 0


def test_parts_joined_are_the_whole_rendering(spark):
    rows = [(c, t, ("ann", "bob", "system", None)[(t + c) % 4], f"text {t} of {c}") for c in (1, 2) for t in range(30)]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    whole = {(r.conv_id, r.speaker): r for r in chat.rotate(df, part_size=1000).collect()}
    joined = {}
    for r in sorted(chat.rotate(df, part_size=4).collect(), key=lambda r: r.part):
        text, mask = joined.get((r.conv_id, r.speaker), ("", []))
        joined[r.conv_id, r.speaker] = (text + r.rendered, mask + [(len(text) + m.start, len(text) + m.end) for m in r.mask])
    assert len(whole) == 6 and joined == {k: (r.rendered, [(m.start, m.end) for m in r.mask]) for k, r in whole.items()}
