"""Spark-native matching and optimal alignment of strings to character-labelled graphs."""
