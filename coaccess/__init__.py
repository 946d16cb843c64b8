"""Spark-native engine for training models whose parameters outgrow memory."""
