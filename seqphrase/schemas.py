"""Schemas of the library's rows, as Spark DDL."""

TOKEN = "struct<form:string,pos:string>"
COMPOUND = "struct<form:string,pos:string,parts:array<struct<form:string,pos:string>>>"
SPAN = "struct<type:string,start:int,end:int>"
CANDIDATE = "struct<rank:int,score:bigint,loglik:double,tags:array<string>>"
SENTENCE = "sent_id string, split string, frame int, text string"
CORPUS = f"{SENTENCE}, words array<{TOKEN}>, raw array<{TOKEN}>, tokens array<{TOKEN}>, full array<{SPAN}>, base array<{SPAN}>"
LEXICON = "word string, len int, pos array<string>, cnt bigint, origin string"
WEIGHTS = "kind string, feat bigint, label int, w bigint"
