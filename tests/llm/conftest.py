import pytest


@pytest.fixture(scope="session")
def odd_documents(spark):
    """Nulls in every column, empty and very long texts, ties, repeated rows and a clashing extra column."""
    rows = [
        (1, "the cat sat on the mat and the dog ran", "en", "b", 5), (2, "the  cat sat\ton the mat and the dog ran", "en", "a", 5), (3, "", None, "a", 5), (4, None, "en", None, 5),
        (5, "der Hund und die Katze <|endoftext|> laufen ▁ weg", "de", "b", None), (5, "der Hund und die Katze <|endoftext|> laufen ▁ weg", "de", "b", None), (6, "word " * 30000, "en", None, 5),
        (7, " \n 12 34 !! ", "en", "c", 5), (None, "le chat et le chien   sont là et \U0001f600 漢字", "fr", "a", 5), (9, "the cat sat on the mat and the dog ran", "en", "b", 5),
    ]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, size long").repartition(3)


@pytest.fixture(scope="session")
def no_documents(odd_documents):
    return odd_documents.limit(0)
