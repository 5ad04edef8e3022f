"""utilseq.catalog"""
