"""utilseq.functions"""
