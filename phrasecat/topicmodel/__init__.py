"""One-topic-per-document model with a jargon switch."""
