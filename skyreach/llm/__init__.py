"""Operations of a large-scale training-data pipeline, as DataFrame-to-DataFrame functions."""
