"""rangesieve.streaming"""
