"""What the allow rules of the secret scan may and may not take off."""

import pytest

from peerjoin.llm.secrets import scan


@pytest.mark.parametrize("s", ["kJhGfDsAqWeRtYuIoPlMnBvCxZ", "QzRtYbNmKjHgFdSaPoIuWeXcVl42", "kJhGfDsAqWeRt_YuIoPlMnBvCxZ12"])
def test_random_letters_are_no_path(s):
    assert scan(f"see {s} there") == [("entropy", 4, 4 + len(s))]


def test_a_placeholder_word_takes_off_its_own_part_alone():
    text = "at api/sample/key=aB3xK9pQ7zLm2VtR8wYc now"
    ((kind, start, end),) = scan(text)
    assert kind == "entropy" and "key=aB3xK9pQ7zLm2VtR8wYc" in text[start:end] and "sample" not in text[start:end]
    assert scan("at aB3xK9pQ7zLm2VtR8wYc/example/qZ7wLm2VtR8wYcB3xK9p now") == [("entropy", 3, 24), ("entropy", 31, 52)]


@pytest.mark.parametrize("s", ["/usr/local/share/docs/Manual2/index", "my-long-article-title-2024-part-3", "HttpRequestMessageHandlerFactory", "SOME_CONSTANT_NAME_VALUE_42", "docs/example-aB3xK9pQ7zLm2VtR8wYc", "your-aB3xK9pQ7zLm2VtR8wYc"])
def test_plain_words_and_placeholders_stay_allowed(s):
    assert scan(f"see {s} there") == []
