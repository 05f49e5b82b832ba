"""rangesieve.operators"""
