"""Operations of a training-data pipeline: ten operators, their queries and their SQL."""
