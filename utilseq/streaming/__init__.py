"""utilseq.streaming"""
