"""Operations of a training-data pipeline. Nothing outside this folder imports it but the entry module and corpus_pipeline."""
