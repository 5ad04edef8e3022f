"""utilseq.sources"""
