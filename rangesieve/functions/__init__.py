"""rangesieve.functions"""
