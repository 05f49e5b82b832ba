"""rangesieve.sources"""
