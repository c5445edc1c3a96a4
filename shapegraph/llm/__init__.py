"""Operations of a training-data pipeline: scoring, similarity joins, extraction, scans and mixing."""
