"""The screen of the personal data operator lets pass whatever the field looks at."""

import pyarrow as pa

from drift_layout.llm import personal_data


def test_credential_words_pass_the_screen():
    texts = ["password:correcthorsebattery", "PassWD: abcdefghijkl", "my pwd", "Secret", "a token", "API-Key", "access_key", "me (at) home", "x [AT] y", "name dot\nnet", "plain words", "", None]
    screen = personal_data._worded(pa.array(texts))
    want = [bool(personal_data._TRIGGER.search(t or "")) for t in texts]
    assert [bool(x) for x in screen] == want and sum(want) == 10
