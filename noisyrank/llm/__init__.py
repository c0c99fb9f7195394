"""Operations of a training-data pipeline, one module each; ``entry`` holds their queries and SQL."""
