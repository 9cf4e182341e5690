"""Operations of a training-data pipeline over documents, pages and conversations. Nothing outside imports this."""
