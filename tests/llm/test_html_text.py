import pytest

from jobdag.llm.html_text import extract_text, render


def test_blocks_lists_tables_and_visibility():
    page = """<html><head><title>no</title><style>p{}</style><script>var t="</p>";</script>
    <body><h1>Head &amp; tail</h1><p>One <b>bold</b>
      line<br>next<p>Two<div hidden>gone</div><div style="color:red; display : none">gone</div><div>Three</div>
    <ul><li>a<li>b<ol start=3><li>x<li>y</ol></ul>
    <table><tr><th>name<th>n<tr><td>apple<td>1<tr><td>fig<td>20</table>
    <pre>
 keep   this
   too</pre><details><summary>More</summary>hidden part</details><!-- no --> tail"""
    assert render(page).split("\n") == [
        "Head & tail", "", "One bold line", "next", "", "Two", "", "Three", "", "- a", "- b", "  3. x", "  4. y", "",
        "name  | n", "apple | 1", "fig   | 20", "", " keep   this", "   too", "", "More", "tail",
    ]


def test_odd_input():
    assert render(None) is None
    assert render("") == "" and render("<div><p></p></div>") == ""
    assert render("a < b and <b>c") == "a < b and c"
    assert render("<p>x<!-- open") == "x"
    assert render("<a href='x") == ""
    assert render("</p></div>x") == "x"
    assert render("<div>" * 5000 + "deep") == "deep"
    assert render("<table><tr><td>a<table><tr><td>in<td>side</table><td>b</table>") == "a         | b\n          |\nin | side |"


def test_any_depth():
    n = 20_000
    assert render("<div>" * n + "<div hidden>secret</div>" + "shown" + "</div>" * n + "<p>after") == "shown\n\nafter"
    assert render("<span>" * n + "x</span>y" + "</span>" * n + "<b>z") == "xyz"
    assert render("<table><tr><td>" * 400 + "cell") == "cell"
    assert render("<ul><li>" * 300 + "item").endswith("item")
    assert render("<p>" + "<i>" * n + "a" + "</p>" * n).strip() == "a"


def test_form_fields_formulas_and_drawings():
    assert render("<p>Name <textarea>two\n lines &amp; more</textarea> <select><option>one<option selected>two</select>") == "Name\n\ntwo\n lines & more\n\none\ntwo"
    assert render("<xmp>a <b>&amp;</b></xmp>") == "a <b>&amp;</b>"
    assert render("x<math><mi>a</mi><mo>+</mo><mn>1</mn><annotation>tex</annotation></math>") == "xa+1"
    assert render("<svg><title>no</title><g>no<path d='M0'/><text>label <tspan>two</tspan></text></g></svg>!") == "label two!"


def test_visibility_is_inherited_and_can_be_undone():
    assert render("<div style='visibility:hidden'>a<p>b<span style='visibility: visible'>c<i>d</i></span>e</div>f") == "cd\n\nf"
    assert render("<div style='display:none'>a<span style='visibility:visible'>b</span></div>c") == "c"
    assert render("<ul><li style='visibility:hidden'>a<li>b</ul>") == "- b"


def test_spans():
    assert render("<table><tr><td rowspan=2>a<td>b<tr><td>c<tr><td>d<td>e</table>") == "a | b\n  | c\nd | e"
    assert render("<table><tr><td colspan=2>wide heading<td>x<tr><td>a<td>b<td>c</table>") == "wide heading | x\na | b        | c"
    assert render("<table><tr><td colspan=99999999>a<td>b</table>").endswith("| b")


def test_result_column_that_is_carried(spark):
    df = spark.createDataFrame([(1, "<p>x", "mine")], "page_id long, html string, text string")
    assert extract_text(df, carry=("page_id", "text"), into="shown").collect()[0].asDict() == {"page_id": 1, "text": "mine", "shown": "x"}
    with pytest.raises(ValueError):
        extract_text(df, carry=("page_id", "text"))


def test_nested_table_stays_in_its_cell():
    lines = render("<table><tr><td>a<table><tr><td>in<td>side</table><td>b</table>").split("\n")
    assert lines[0].startswith("a") and lines[0].endswith("| b") and any("in | side" in x for x in lines)
