"""Decentralised model training and its analysis on Spark."""
