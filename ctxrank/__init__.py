"""Context-aware, cosine-ranked top-k retrieval on Spark, and the operators around it."""
